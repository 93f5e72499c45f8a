"""Language of texts, word by word: scripts narrow the languages, Viterbi smooths the labels.

A word's score in a language is the sum of the log-probabilities of its hashed letter
runs (one to three letters, ends marked), from counts over all training texts. Languages
whose texts hardly hold a word's script are out for that word. The labels of a text are
the sequence with the best sum of word scores less a penalty for each change of language,
which gives the spans of a text in several languages.
"""

from __future__ import annotations

import re
import zlib
from bisect import bisect_right
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from binstrata.llm.common import once_per_worker, slices

BUCKETS = 1 << 16
#: Numbers that are no digits (fractions, numerals of scripts) count as word characters in `re`; they are no letters.
NUMBERS = "".join(c for c in map(chr, range(0x80, 0x110000)) if c.isalnum() and not c.isalpha() and not c.isdecimal())
WORD = re.compile(rf"[^\W\d_{NUMBERS}]+")
#: The same for texts without such numbers, and much faster.
PLAIN_WORD = re.compile(r"[^\W\d_]+")
WORDS_KEPT = 500_000
WORDS_COUNTED = 500_000
#: Words whose scores are held at once; a longer text is taken alone.
WORDS_AT_ONCE = 400_000
UNKNOWN = "und"
#: First code point, last code point, script.
SCRIPTS = (
    (0x0041, 0x024F, "latin"),
    (0x0250, 0x02AF, "latin"),
    (0x0370, 0x03FF, "greek"),
    (0x0400, 0x052F, "cyrillic"),
    (0x0530, 0x058F, "armenian"),
    (0x0590, 0x05FF, "hebrew"),
    (0x0600, 0x077F, "arabic"),
    (0x08A0, 0x08FF, "arabic"),
    (0x0900, 0x097F, "devanagari"),
    (0x0980, 0x09FF, "bengali"),
    (0x0B80, 0x0BFF, "tamil"),
    (0x0E00, 0x0E7F, "thai"),
    (0x10A0, 0x10FF, "georgian"),
    (0x1100, 0x11FF, "hangul"),
    (0x1200, 0x137F, "ethiopic"),
    (0x1E00, 0x1EFF, "latin"),
    (0x1F00, 0x1FFF, "greek"),
    (0x2C60, 0x2C7F, "latin"),
    (0x3040, 0x309F, "kana"),
    (0x30A0, 0x30FF, "kana"),
    (0x3400, 0x4DBF, "han"),
    (0x4E00, 0x9FFF, "han"),
    (0xAC00, 0xD7AF, "hangul"),
    (0xF900, 0xFAFF, "han"),
    (0x20000, 0x323AF, "han"),
)
_STARTS = [s[0] for s in SCRIPTS]
SCRIPT_NAMES = sorted({s[2] for s in SCRIPTS}) + ["other"]


def script(word: str) -> str:
    """Script of a word's first letter."""
    at = bisect_right(_STARTS, ord(word[0])) - 1
    return SCRIPTS[at][2] if at >= 0 and ord(word[0]) <= SCRIPTS[at][1] else "other"


def words_of(text: str) -> list[str]:
    found = PLAIN_WORD.findall(text)
    if not text.isascii() and found and not "".join(found).isalpha():
        found = WORD.findall(text)
    return [w.lower() for w in found]


class Buckets(dict):
    """Letter runs to their buckets; there are few, so they are remembered."""

    def __missing__(self, run: str) -> int:
        if len(self) > WORDS_KEPT:
            self.clear()
        self[run] = bucket = zlib.crc32(run.encode("utf-8")) % BUCKETS
        return bucket


class ScriptNumbers(dict):
    """First letters to the numbers of their scripts."""

    def __missing__(self, letter: str) -> int:
        self[letter] = number = SCRIPT_NAMES.index(script(letter))
        return number


def runs(word: str, bucket_of: Buckets) -> list[int]:
    marked = f"^{word}$"
    n = len(word)
    found = [*word, *[marked[i : i + 2] for i in range(n + 1)], *[marked[i : i + 3] for i in range(n)]]
    return list(map(bucket_of.__getitem__, found))


@dataclass
class Model:
    """logs: (buckets, languages); allowed: (scripts, languages)."""

    languages: list[str]
    logs: np.ndarray
    allowed: np.ndarray
    penalty: float

    def word_scores(self, found: list[list[int]], scripts: list[int]) -> np.ndarray:
        """Scores of words given by their buckets and scripts, all at once."""
        starts = np.cumsum([0, *map(len, found[:-1])])
        scores = np.add.reduceat(self.logs[np.fromiter(chain.from_iterable(found), dtype=np.int64)], starts, axis=0)
        fit = self.allowed[scripts]
        fit |= ~fit.any(axis=1, keepdims=True)
        return np.where(fit, scores, scores.min(axis=1, keepdims=True) - 1000.0)


def train(docs: DataFrame, lang_col: str = "lang", text_col: str = "text", penalty: float = 12.0, least_share: float = 0.002) -> Model:
    """Counts over all rows with a language and a text; no bound on the rows.

    Tasks count words first and hashed runs of the distinct words then, so that the
    result is at most BUCKETS rows a language and task, summed before it leaves.
    `least_share`: of a script's letters that a language must hold to be its candidate.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals: dict[str, np.ndarray] = {}
        words: dict[str, Counter] = {}
        bucket_of, script_of = Buckets(), ScriptNumbers()

        def settle() -> None:
            for lang, counter in words.items():
                total = totals.setdefault(lang, np.zeros(BUCKETS + len(SCRIPT_NAMES), dtype=np.int64))
                split, heads, scripts = Counter(), defaultdict(int), defaultdict(int)
                for piece, n in counter.items():
                    for word in words_of(piece):
                        split[word] += n
                for word, n in split.items():
                    scripts[script_of[word[0]]] += n * len(word)
                    for bucket in runs(word, bucket_of):
                        heads[bucket] += n
                for at, n in (*heads.items(), *((BUCKETS + i, n) for i, n in scripts.items())):
                    total[at] += n
            words.clear()

        for part in slices(batches):
            for lang, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                words.setdefault(lang, Counter()).update(text.split())
            if sum(map(len, words.values())) > WORDS_COUNTED:
                settle()
        settle()
        for lang, total in totals.items():
            used = np.flatnonzero(total)
            yield pa.record_batch([pa.array([lang] * len(used), pa.string()), pa.array(used.astype(np.int32)), pa.array(total[used])], names=["lang", "bucket", "n"])

    rows = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(lang_col).cast("string"), F.col(text_col).cast("string"))
    # at most BUCKETS rows for each language reach the driver
    counts = rows.mapInArrow(count, "lang string, bucket int, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n")).toPandas()
    languages = sorted(counts["lang"].unique())
    grid = np.zeros((BUCKETS + len(SCRIPT_NAMES), len(languages)))
    grid[counts["bucket"].to_numpy(), [languages.index(x) for x in counts["lang"]]] = counts["n"].to_numpy()
    heads, letters = grid[:BUCKETS], grid[BUCKETS:]
    smooth = heads + 0.1
    share = letters / np.maximum(letters.sum(axis=1, keepdims=True), 1)
    return Model(languages, np.log(smooth / smooth.sum(axis=0, keepdims=True)).astype(np.float32), share >= least_share, penalty)


def viterbi(scores: np.ndarray, lengths: np.ndarray, penalty: float) -> np.ndarray:
    """Best labels of several sequences laid end to end; one step at a time for all of them.

    Ties go to staying, then to the language that comes first.
    """
    langs = scores.shape[1]
    labels = np.zeros(len(scores), dtype=np.int16)
    starts = np.concatenate([[0], np.cumsum(lengths)[:-1]]).astype(np.int64)
    order = np.argsort(-lengths, kind="stable")
    starts, lengths = starts[order], lengths[order]
    came = np.zeros((len(scores), langs), dtype=np.int16)
    every = np.arange(langs, dtype=np.int16)
    active = int((lengths > 0).sum())
    if not active:
        return labels
    best = scores[starts[:active]].astype(np.float64)
    final = np.zeros((len(lengths), langs))
    final[:active] = best
    for step in range(1, int(lengths[0])):
        active = int(np.searchsorted(-lengths, -step, side="left"))
        best = best[:active]
        top = best.argmax(axis=1)
        switch = best[np.arange(active), top][:, None] - penalty
        moved = switch > best
        at = starts[:active] + step
        came[at] = np.where(moved, top[:, None], every)
        best = np.where(moved, switch, best) + scores[at]
        final[:active] = best
    now = final.argmax(axis=1)
    for step in range(int(lengths[0]) - 1, -1, -1):
        active = int(np.searchsorted(-lengths, -step, side="left"))
        at = starts[:active] + step
        labels[at] = now[:active]
        if step:
            now[:active] = came[at, now[:active]]
    return labels


class Labeller(dict):
    """Pieces between blanks to the rows of `table` that hold their words' scores."""

    def __init__(self, model: Model):
        super().__init__()
        self.model = model
        self.rows: dict[str, int] = {}
        self.fresh: list[str] = []
        self.table = np.zeros((0, len(model.languages)), dtype=np.float32)
        self.letters = np.zeros(0, dtype=np.int64)
        self.bucket_of, self.script_of = Buckets(), ScriptNumbers()

    def __missing__(self, piece: str) -> tuple[int, ...]:
        out = []
        for word in words_of(piece):
            row = self.rows.get(word)
            if row is None:
                row = self.rows[word] = len(self.rows)
                self.fresh.append(word)
            out.append(row)
        self[piece] = found = tuple(out)
        return found

    def settle(self) -> None:
        """Score the words that came up since the last time."""
        if self.fresh:
            scores = self.model.word_scores([runs(w, self.bucket_of) for w in self.fresh], [self.script_of[w[0]] for w in self.fresh])
            self.table = np.concatenate([self.table, scores.astype(np.float32)])
            self.letters = np.concatenate([self.letters, np.array(list(map(len, self.fresh)), dtype=np.int64)])
            self.fresh = []

    def label(self, texts: list[str]) -> list[tuple[np.ndarray, np.ndarray]]:
        """Letters of each word and its label, for each text.

        If no stretch of words gains as much as one change costs over the language that
        is best for the whole text, that language is the best sequence; the others go
        through Viterbi.
        """
        if len(self) > WORDS_KEPT:
            self.clear()
            self.rows.clear()
            self.table, self.letters = self.table[:0], self.letters[:0]
        rows = [np.fromiter(chain.from_iterable(map(self.__getitem__, t.split())), dtype=np.int64) for t in texts]
        self.settle()
        penalty = self.model.penalty
        labels: list[np.ndarray | None] = []
        for found in rows:
            scores = self.table[found]
            if not len(found):
                labels.append(found)
                continue
            best = int(scores.sum(axis=0, dtype=np.float64).argmax())
            gain = scores - scores[:, best : best + 1]
            gain[:, best] = -np.inf
            total = np.cumsum(gain.max(axis=1), dtype=np.float64)
            lowest = np.minimum.accumulate(np.concatenate([[0.0], total[:-1]]))
            labels.append(np.full(len(found), best) if (total - lowest).max() <= penalty else None)
        mixed = [i for i, x in enumerate(labels) if x is None]
        if mixed:
            lengths = np.array([len(rows[i]) for i in mixed], dtype=np.int64)
            got = viterbi(self.table[np.concatenate([rows[i] for i in mixed])], lengths, penalty)
            for i, part in zip(mixed, np.split(got, np.cumsum(lengths)[:-1]), strict=True):
                labels[i] = part
        return [(self.letters[r], x) for r, x in zip(rows, labels, strict=True)]


def _lots(texts: list[str]) -> Iterator[list[int]]:
    """Texts of like length together, so that few steps run over few of them."""
    lot, size = [], 0
    for i in sorted(range(len(texts)), key=lambda i: len(texts[i])):
        guess = len(texts[i]) // 2 + 1
        if lot and size + guess > 3 * WORDS_AT_ONCE:
            yield lot
            lot, size = [], 0
        lot.append(i)
        size += guess
    if lot:
        yield lot


def spans_of(text: str, labels: np.ndarray, languages: list[str]) -> list[tuple[int, int, str]]:
    """Code-point spans (start, end, language): from a run's first letter to its last."""
    out: list[tuple[int, int, str]] = []
    for match, label in zip(WORD.finditer(text), labels.tolist(), strict=False):
        name = languages[label]
        if out and out[-1][2] == name:
            out[-1] = (out[-1][0], match.end(), name)
        else:
            out.append((match.start(), match.end(), name))
    return out


def identify(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", spans: bool = True) -> DataFrame:
    """Rows (id, lang_pred, score[, spans array<struct<start,end,lang>>]), one for each input row.

    lang_pred is the language of most letters (ties: the first by name) and score its
    share of them. Texts without letters, null and empty ones included, and all texts if
    nothing was learnt, get `und` and score 0.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)
    shape = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("lang", pa.string())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        langs = shared.value.languages
        labeller = once_per_worker("langid", float(shared.value.logs.sum()), lambda: Labeller(shared.value))
        for part in slices(batches, 2048):
            texts = [t or "" for t in part.column(1).to_pylist()]
            names, scores, found = [UNKNOWN] * len(texts), [0.0] * len(texts), [[] for _ in texts]
            for lot in _lots(texts) if langs else ():
                for i, (sizes, labels) in zip(lot, labeller.label([texts[i] for i in lot]), strict=True):
                    if len(sizes):
                        letters = np.bincount(labels, weights=sizes, minlength=len(langs))
                        names[i], scores[i] = langs[int(letters.argmax())], float(letters.max() / letters.sum())
                        if spans:
                            found[i] = [{"start": a, "end": b, "lang": c} for a, b, c in spans_of(texts[i], labels, langs)]
            columns = [part.column(0), pa.array(names, pa.string()), pa.array(scores, pa.float64())] + ([pa.array(found, shape)] if spans else [])
            yield pa.record_batch(columns, names=["id", "lang_pred", "score", "spans"][: len(columns)])

    kind = dict(docs.dtypes)[id_col]
    schema = f"id {kind}, lang_pred string, score double" + (", spans array<struct<start:int,end:int,lang:string>>" if spans else "")
    return docs.select(docs[id_col].alias("id"), docs[text_col].cast("string")).mapInArrow(run, schema).withColumnRenamed("id", id_col)
