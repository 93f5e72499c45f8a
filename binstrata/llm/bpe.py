"""Byte-level BPE: whole texts to token ids and back, in time linear in the text.

Instead of replaying merges, the encoder walks a piece from left to right. At each byte
it takes the longest vocabulary entry that starts there (found for all positions at once
by an Aho-Corasick automaton over the bytes read as Latin-1) and keeps it if it may stand
next to the token before it; if not, it tries the next shorter entry, and if none is left
it gives back the token before. Two tokens may be neighbours exactly if merging their
concatenation gives the two tokens again, which is decided by undoing merges from the
inside and is remembered per pair. The result is the one that merging by rank gives.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from binstrata.llm.common import once_per_worker, slices

PIECES_KEPT = 400_000
PAIRS_KEPT = 2_000_000
#: Longer pieces are encoded afresh each time.
PIECE_CHARS_KEPT = 48


def read_ranks(path: str) -> dict[bytes, int]:
    """Vocabulary file: a base64 token and its rank on each line."""
    with open(path, "rb") as lines:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}


def replay_merges(piece: bytes, ranks: dict[bytes, int], below: int | None = None) -> list[bytes]:
    """Merge the neighbours of lowest rank until none is left; `below` bounds the ranks used.

    Quadratic; only vocabulary entries are put through it, when the tables are made.
    """
    parts = [piece[i : i + 1] for i in range(len(piece))]
    while len(parts) > 1:
        rank, at = min((ranks.get(a + b, 1 << 60), i) for i, (a, b) in enumerate(zip(parts, parts[1:], strict=False)))
        if rank == 1 << 60 or (below is not None and rank >= below):
            break
        parts[at : at + 2] = [parts[at] + parts[at + 1]]
    return parts


class Tables:
    """What encoding needs, made once on the driver and broadcast (its size is the vocabulary's)."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.halves: dict[int, tuple[int, int]] = {}
        for token, rank in ranks.items():
            if len(token) > 1:
                parts = replay_merges(token, ranks, below=rank)
                if len(parts) == 2:
                    self.halves[rank] = (ranks[parts[0]], ranks[parts[1]])
        # an entry that merging never forms may still be a whole piece, but no part of one
        self.parts = {t: r for t, r in ranks.items() if len(t) == 1 or r in self.halves}


def newer_symbols(classes: tuple[str, ...] = (r"\p{L}", r"\p{N}")) -> str:
    """A pattern of the characters that `regex` has in a class and tiktoken's engine, of an older Unicode, has in none.

    Its encoder drops what its pattern does not match, so one text of all characters tells
    what a class holds there. Empty if the two agree.
    """
    import regex
    import tiktoken

    every = "".join(chr(c) for c in range(0x110000) if not 0xD800 <= c < 0xE000)
    single = {bytes([i]): i for i in range(256)}
    newer: set[int] = set()
    for name in classes:
        theirs = tiktoken.Encoding("probe", pat_str=name, mergeable_ranks=single, special_tokens={}).encode_ordinary(every)
        newer.update(map(ord, set(regex.findall(name, every)) - set(bytes(theirs).decode())))
    starts = sorted(c for c in newer if c - 1 not in newer)
    ends = sorted(c for c in newer if c + 1 not in newer)
    return "[" + "".join(f"\\U{a:08x}-\\U{b:08x}" for a, b in zip(starts, ends, strict=True)) + "]" if newer else ""


class Codec:
    def __init__(self, tables: Tables, pattern: str, newer: str = ""):
        import ahocorasick
        import regex

        self.pattern = regex.compile(pattern)
        self.newer = re.compile(newer) if newer else None
        self.ranks, self.halves = tables.ranks, tables.halves
        size = max(tables.ranks.values()) + 1
        self.bytes_of: list[bytes] = [b""] * size
        for token, rank in tables.ranks.items():
            self.bytes_of[rank] = token
        self.length = np.fromiter(map(len, self.bytes_of), dtype=np.int64, count=size)
        self.merged = {pair: rank for rank, pair in self.halves.items()}
        self.shorter: dict[int, int] = {}
        for token, rank in tables.parts.items():
            for n in range(len(token) - 1, 0, -1):
                if (found := tables.parts.get(token[:n])) is not None:
                    self.shorter[rank] = found
                    break
        self.automaton = ahocorasick.Automaton()
        for token, rank in tables.parts.items():
            self.automaton.add_word(token.decode("latin-1"), (rank, len(token)))
        self.automaton.make_automaton()
        self.pairs: dict[tuple[int, int], bool] = {}
        self.pieces: dict[str, bytes] = {}

    def neighbours(self, left: int, right: int) -> bool:
        key = (left, right)
        known = self.pairs.get(key)
        if known is None:
            if len(self.pairs) >= PAIRS_KEPT:
                self.pairs.clear()
            known = self.pairs[key] = self._stay_apart(left, right)
        return known

    def _stay_apart(self, left: int, right: int) -> bool:
        """Undo the later of the two merges that face the seam, again and again.

        A merge over the seam would have come first if its rank is below that of the
        merge just undone; then the two tokens do not arise side by side. Of equal ranks
        the left one merges first.
        """
        bound = 1 << 60
        while True:
            over = self.merged.get((left, right))
            if over is not None and over < bound:
                return False
            undo_left, undo_right = left in self.halves, right in self.halves
            if not (undo_left or undo_right):
                return True
            if undo_left and (not undo_right or left > right):
                bound, left = left, self.halves[left][1]
            else:
                bound, right = right + 1, self.halves[right][0]

    def encode_piece(self, piece: bytes) -> list[int]:
        whole = self.ranks.get(piece)
        if whole is not None:
            return [whole]
        longest = [0] * len(piece)
        for last, (rank, n) in self.automaton.iter(piece.decode("latin-1")):
            longest[last - n + 1] = rank  # ends ascend, so the longest is written last
        out: list[int] = []
        dead = bytearray(len(piece) + 1)
        at, end = 0, len(piece)
        token: int | None = longest[0]
        while at < end:
            while token is not None:
                after = at + len(self.bytes_of[token])
                if not dead[after] and (not out or self.neighbours(out[-1], token)):
                    break
                token = self.shorter.get(token)
            if token is None:
                dead[at] = 1
                gone = out.pop()
                at -= len(self.bytes_of[gone])
                token = self.shorter.get(gone)
                continue
            out.append(token)
            at = after
            token = longest[at] if at < end else None
        return out

    def _packed(self, piece: str) -> bytes:
        ids = np.array(self.encode_piece(piece.encode("utf-8")), dtype="<u4").tobytes()
        if len(piece) <= PIECE_CHARS_KEPT:
            if len(self.pieces) >= PIECES_KEPT:
                self.pieces.clear()
            self.pieces[piece] = ids
        return ids

    def split(self, text: str) -> list[str]:
        """The pattern's matches. Symbols that tiktoken does not know are cut as private ones, which no class holds."""
        if self.newer is None or text.isascii() or not self.newer.search(text):
            return self.pattern.findall(text)
        return [text[m.start() : m.end()] for m in self.pattern.finditer(self.newer.sub("\ue000", text))]

    def encode(self, text: str | None) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        known, fresh = self.pieces.get, self._packed
        return b"".join([known(p) or fresh(p) for p in self.split(text or "")])

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, np.frombuffer(ids, dtype="<u4").tolist()))


class Tokenizer:
    """Byte-level BPE for a session: a vocabulary file and the pattern that cuts texts into pieces."""

    def __init__(self, spark: SparkSession, path: str, pattern: str):
        self.key = (path, pattern, newer_symbols())
        self.shared = spark.sparkContext.broadcast(Tables(read_ranks(path)))

    def codec(self) -> Codec:
        return once_per_worker("bpe", self.key, lambda: Codec(self.shared.value, *self.key[1:]))

    def __getstate__(self):
        return {"key": self.key, "shared": self.shared}


def default_tokenizer(spark: SparkSession, name: str = "byte_bpe_multi_50k.tiktoken") -> Tokenizer:
    from binstrata import _tokenizer_assets

    return Tokenizer(spark, _tokenizer_assets.path(name), _tokenizer_assets.PATTERN)


def encode_documents(df: DataFrame, tokenizer: Tokenizer, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows (id, ids array<int>), one for each input row.

    A null or empty text has no ids. Repeated rows stay repeated. Other columns, whatever
    their names, are left out. An empty table gives no rows.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = tokenizer.codec()
        for part in slices(batches):
            packed = [codec.encode(t) for t in part.column(1).to_pylist()]
            flat = np.frombuffer(b"".join(packed), dtype="<u4").astype(np.int32)
            ends = np.concatenate([[0], np.cumsum([len(p) // 4 for p in packed])]).astype(np.int32)
            yield pa.record_batch([part.column(0), pa.ListArray.from_arrays(ends, flat)], names=["id", "ids"])

    kind = dict(df.dtypes)[id_col]
    return df.select(df[id_col].alias("id"), df[text_col].cast("string")).mapInArrow(run, f"id {kind}, ids array<int>").withColumnRenamed("id", id_col)


def decode_documents(df: DataFrame, tokenizer: Tokenizer, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """Rows (id, bytes binary): what the ids stand for; null ids give no bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = tokenizer.codec()
        for part in slices(batches):
            out = [codec.decode(np.array(x or [], dtype="<u4").tobytes()) for x in part.column(1).to_pylist()]
            yield pa.record_batch([part.column(0), pa.array(out, pa.binary())], names=["id", "bytes"])

    kind = dict(df.dtypes)[id_col]
    return df.select(df[id_col].alias("id"), df[ids_col]).mapInArrow(run, f"id {kind}, bytes binary").withColumnRenamed("id", id_col)


def round_trip(df: DataFrame, tokenizer: Tokenizer, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode and decode in one pass: id, n_tokens, ids_sha256, decoded_sha256.

    The same codec as `encode_documents` and `decode_documents`; only digests leave the
    worker, so the pass writes a few bytes a row and shuffles nothing.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = tokenizer.codec()
        for part in slices(batches):
            counts, digests, backs = [], [], []
            for text in part.column(1).to_pylist():
                ids = codec.encode(text)
                counts.append(len(ids) // 4)
                digests.append(hashlib.sha256(ids).hexdigest())
                backs.append(hashlib.sha256(codec.decode(ids)).hexdigest())
            yield pa.record_batch([part.column(0), pa.array(counts, pa.int64()), pa.array(digests, pa.string()), pa.array(backs, pa.string())], names=["id", "n_tokens", "ids_sha256", "decoded_sha256"])

    kind = dict(df.dtypes)[id_col]
    out = df.select(df[id_col].alias("id"), df[text_col].cast("string")).mapInArrow(run, f"id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")
    return out.withColumnRenamed("id", id_col)
