"""Personal data: candidates from generators, scored by boosted trees, in SQL functions only.

Base spans are what fixed patterns and checks find; they always stay. Generators with
loose and tight patterns propose candidates that overlap freely: parts of base spans,
numbers that a base match swallowed, forms that no base pattern knows. A base span is an
example of personal data and a candidate that fails its kind's check (Luhn, parts of an
address, digits of a number, dots of a host) is an example of none. The trees never see
what the check computes; from form and surroundings they learn where candidates pass it.
The rest, candidates that pass the check and are no base span, is what they decide on:
a number with a right checksum amid letters and digits is left alone, the same number
where cards stand is taken.

Features are small integers, so all examples of the corpus add up to a short table of
feature rows with counts; the trees of each kind are fitted to its rows, become one SQL
expression, and the threshold of the kind is the least score that is precise enough on
the half of the corpus that the trees did not see.

Work is linear in the matches of a text but for small blocks: positions and overlaps come
from passes over sorted arrays, never from pairs.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from binstrata.llm.common import cut

KINDS = ("email", "ip", "card", "phone")
#: The base patterns, one for each kind. Repeats that nothing after them could
#: shorten are possessive and starts inside a run are skipped (\G: after the last match, where
#: a run may go on), which changes no match and keeps long runs linear. A card's match is a
#: whole run of digits and single separators; runs of fewer digits than its check asks are skipped.
BASE = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]+",
    "card": r"(?<![0-9])(?<![0-9][\x20-])[0-9](?:[\x20-]?[0-9]){13,}+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
GENERATORS = {
    "email": (BASE["email"], r"[A-Za-z0-9._%+-]{1,64} ?[\(\[]at[\)\]] ?[A-Za-z0-9-]{1,63}(?:(?:\.| ?[\(\[]dot[\)\]] ?)[A-Za-z0-9-]{1,63}){0,8}", r"(?:(?<![A-Za-z0-9_%+-])|\G)[A-Za-z0-9_%+-]++@[A-Za-z0-9-]*+"),
    "ip": (BASE["ip"], r"(?:(?<![0-9])|\G)[0-9]++(?:\.[0-9]++){2,}+", r"(?<![0-9.])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?![0-9]|\.[0-9])", r"(?<![0-9])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?![0-9])", r"(?<![0-9.])[0-9]{1,3}(?:\.[0-9]{1,3}){2}(?![0-9])"),
    "card": (BASE["card"], r"(?<![0-9])[0-9]{8,19}(?![0-9])", r"(?<![0-9])[0-9]{4}(?:[\x20-][0-9]{4}){2}[\x20-][0-9]{2,7}(?![0-9])"),
    "phone": (BASE["phone"], r"\+[0-9]{1,3}[\x20.-]?(?:\([0-9]{2,4}\)|[0-9]{2,4})[\x20.-]?[0-9]{3,4}[\x20.-]?[0-9]{4}(?![0-9])", r"\([0-9]{3}\)\x20?[0-9]{3}-[0-9]{4}(?![0-9])", r"(?<![0-9])[0-9]{2,4}(?:[\x20.-][0-9]{2,4}){2,4}(?![0-9])"),
}
#: Form and surroundings by kind: nothing of what the kind's check computes.
FEATURES = {
    "email": ("before", "after", "cue", "front", "tail", "digits"),
    "ip": ("before", "after", "cue", "digits", "lead"),
    "card": ("before", "after", "cue", "groups", "digits", "lead"),
    "phone": ("before", "after", "cue", "groups", "parens", "tail"),
}
SPAN = "struct<start:int,stop:int,s:string,before:string,after:string>"
PLACE = "struct<kind:int,start:int,stop:int>"
#: Words before a candidate: of secrets, of versions, of contacts.
CUES = (("token", "password", "secret", "key", "hash", "id"), ("version", "release", "build", "section"), ("call", "phone", "tel", "fax", "mobile", "mail", "card", "visa", "ip", "host", "server", "address"))
#: Share of arbitrary candidates that pass a kind's check by chance: one digit in ten closes a Luhn sum; else taken as even.
CHANCE = {"card": 0.1}
TREES, RATE, PRECISION = 24, 0.4, 0.9
#: Elements of an array that one step of a pass rebuilds; characters of context.
BLOCK, CONTEXT = 64, 24


def let(value: Column, use: Callable[[Column], Column]) -> Column:
    """`use(value)` with the value computed once."""
    return F.element_at(F.transform(F.array(value), use), 1)


def scan(items: Column, state: Column, kind: str, step: Callable[[Column, Column], Column]) -> Column:
    """One pass over an array with a state: step(state, x) gives struct(state, out), `out` an array<kind>.

    What comes out is put together block by block, as growing one array element by
    element would copy it each time.
    """
    empty = F.array().cast(f"array<{kind}>")

    def one(acc: Column, x: Column) -> Column:
        return let(step(acc["state"], x), lambda r: F.struct(r["state"].alias("state"), F.concat(acc["out"], r["out"]).alias("out")))

    def run(every: Column) -> Column:
        def block(acc: Column, i: Column) -> Column:
            part = F.aggregate(F.slice(every, i * BLOCK + 1, F.lit(BLOCK)), F.struct(acc["state"].alias("state"), empty.alias("out")), one)
            return let(part, lambda r: F.struct(r["state"].alias("state"), F.concat(acc["out"], F.array(r["out"])).alias("out")))

        blocks = F.sequence(F.lit(0), F.expr("0") + F.floor(F.greatest(F.size(every) - 1, F.lit(0)) / BLOCK).cast("int"))
        start = F.struct(state.alias("state"), F.array().cast(f"array<array<{kind}>>").alias("out"))
        return F.aggregate(blocks, start, block, lambda acc: F.flatten(acc["out"]))

    return let(items, run)


def found(text: Column, pattern: str) -> Column:
    """Matches with code-point positions and the characters beside them: `split` leaves the gaps between matches."""
    parts = F.struct(F.split(text, pattern, -1).alias("gaps"), F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("hits"))

    def items(p: Column) -> Column:
        after = lambda i: F.coalesce(F.nullif(F.get(p["gaps"], i + 1), F.lit("")), F.get(p["hits"], i + 1), F.lit(""))
        return F.transform(p["hits"], lambda h, i: F.struct(F.get(p["gaps"], i).alias("gap"), h.alias("hit"), F.substring(after(i), 1, 1).alias("after")))

    def step(state: Column, x: Column) -> Column:
        start = state["at"] + F.length(x["gap"])
        before = F.right(F.concat(state["tail"], x["gap"]), F.lit(CONTEXT))
        out = F.struct(start.alias("start"), (start + F.length(x["hit"])).alias("stop"), x["hit"].alias("s"), before.alias("before"), x["after"].alias("after"))
        return let(out, lambda o: F.struct(F.struct(o["stop"].alias("at"), F.right(F.concat(o["before"], o["s"]), F.lit(CONTEXT)).alias("tail")).alias("state"), F.array(o).alias("out")))

    return scan(let(parts, items), F.struct(F.lit(0).alias("at"), F.lit("").alias("tail")), SPAN, step)


def _digits(s: Column) -> Column:
    return F.regexp_replace(s, "[^0-9]", "")


def _luhn(digits: Column) -> Column:
    turned = F.reverse(digits)

    def add(acc: Column, i: Column) -> Column:
        d = F.substring(turned, i, F.lit(1)).cast("int")
        return acc + F.when(i % 2 == 1, d).otherwise(d * 2 - F.when(d > 4, 9).otherwise(0))

    return F.aggregate(F.sequence(F.lit(1), F.length(digits)), F.lit(0), add) % 10 == 0


def valid(kind: str, s: Column) -> Column:
    """The check that a match of a kind's base pattern has to pass; for e-mail it says what the pattern asks of hosts."""
    if kind == "email":
        plain = F.regexp_replace(F.regexp_replace(s, r" ?[\(\[]at[\)\]] ?", "@"), r" ?[\(\[]dot[\)\]] ?", ".")
        return plain.rlike(r"@[A-Za-z0-9-]+\.[A-Za-z0-9-]")
    if kind == "ip":
        parts = F.split(s, r"\.")
        return (F.size(parts) == 4) & F.forall(parts, lambda p: let(F.ltrim(p, F.lit("0")), lambda bare: (F.length(bare) <= 3) & (F.coalesce(bare.try_cast("int"), F.lit(0)) <= 255)))
    n = F.length(_digits(s))
    if kind == "phone":
        return n.between(10, 15)
    return F.when(n.between(14, 19), _luhn(_digits(s))).otherwise(False)


def _side(char: Column) -> Column:
    """Class of a neighbouring character: 0 end or blank, 1 letter, 2 digit, 3 quote or =, 4 dot or @, 5 other."""
    return F.when((char == "") | char.rlike(r"\s"), 0).when(char.rlike(r"\p{L}"), 1).when(char.rlike("[0-9]"), 2).when(char.rlike("[\"'=:]"), 3).when(char.rlike(r"[.@+-]"), 4).otherwise(5)


def _feature(name: str, x: Column) -> Column:
    s, most = x["s"], lambda c, n: F.least(c, F.lit(n))
    if name == "before":
        return _side(F.right(x["before"], F.lit(1)))
    if name == "after":
        return _side(x["after"])
    if name == "cue":  # the word before: of secrets, of versions, of contacts
        word = F.lower(F.regexp_extract(x["before"], r"([A-Za-z]+)[^A-Za-z]*$", 1))
        return let(word, lambda w: F.coalesce(*(F.when(w.isin(*told), i + 1) for i, told in enumerate(CUES)), F.lit(0)))
    if name == "digits":
        return most(F.length(_digits(s)), 20)
    if name == "groups":
        return most(F.size(F.split(F.regexp_replace(s, "^[^0-9]+|[^0-9]+$", ""), "[^0-9]+")), 8)
    if name == "lead":
        return F.coalesce(F.substring(_digits(s), 1, 1).try_cast("int"), F.lit(-1))
    if name == "parens":
        return s.contains("(").cast("int")
    if name == "tail":
        return most(F.length(F.regexp_extract(s, "[A-Za-z0-9]*$", 0)), 8)
    if name == "front":
        return most(F.floor(F.length(F.regexp_extract(s, r"^[^@\[(]*", 0)) / 4), 4)
    raise ValueError(name)


def _worth(kind: str, text: Column) -> Column:
    """Whether a text can hold a kind at all; most texts are done with here."""
    return text.contains("@") | text.contains("at]") | text.contains("at)") if kind == "email" else text.rlike("[0-9]")


def _proposed(kind: str, text: Column) -> Column:
    """All candidates of a kind, each once, in order: start, stop, other (0: a base span), valid, features."""
    names = FEATURES[kind]
    fields = "struct<start:int,stop:int,other:int,valid:int," + ",".join(f"{f}:int" for f in names) + ">"

    raw = "struct<start:int,stop:int,other:int,s:string,before:string,after:string>"

    def read(pattern: str) -> Column:
        other = (lambda x: 1 - F.coalesce(valid(kind, x["s"]), F.lit(False)).cast("int")) if pattern == BASE[kind] else (lambda x: F.lit(1))
        return F.transform(found(text, pattern), lambda x: F.struct(x["start"].alias("start"), x["stop"].alias("stop"), other(x).alias("other"), x["s"].alias("s"), x["before"].alias("before"), x["after"].alias("after")).cast(raw))

    def first(state: Column, x: Column) -> Column:
        fresh = (x["start"] != state["start"]) | (x["stop"] != state["stop"])
        passed = F.coalesce(valid(kind, x["s"]), F.lit(False)).cast("int")
        features = [F.coalesce(_feature(f, x).cast("int"), F.lit(0)).alias(f) for f in names]
        one = F.struct(x["start"].alias("start"), x["stop"].alias("stop"), x["other"].alias("other"), passed.alias("valid"), *features).cast(fields)
        return F.struct(F.struct(x["start"].alias("start"), x["stop"].alias("stop")).alias("state"), F.when(fresh, F.array(one)).otherwise(F.array().cast(f"array<{fields}>")).alias("out"))

    every = F.concat(*map(read, GENERATORS[kind]))
    once = scan(F.sort_array(every), F.struct(F.lit(-1).alias("start"), F.lit(-1).alias("stop")), fields, first)
    return F.when(_worth(kind, text), once).otherwise(F.array().cast(f"array<{fields}>"))


def candidates(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Rows (id, email, ip, card, phone): the candidates of each kind, with features."""
    text = F.coalesce(df[text_col].cast("string"), F.lit(""))
    rows = df.select(df[id_col].alias("id"), text.alias("text"))
    return rows.select("id", *(_proposed(kind, F.col("text")).alias(kind) for kind in KINDS))


@dataclass
class Trees:
    """Depth-two trees: (feature, cut, (feature, cut, leaf, leaf), (feature, cut, leaf, leaf)), and the least score taken."""

    bias: float = 0.0
    trees: list[tuple] = field(default_factory=list)
    threshold: float = 2.0

    def column(self, x: Column) -> Column:
        total = F.lit(self.bias)
        for f, c, low, high in self.trees:
            side = [F.when(x[g] <= d, F.lit(a)).otherwise(F.lit(b)) for g, d, a, b in (low, high)]
            total = total + F.when(x[f] <= c, side[0]).otherwise(side[1])
        return 1 / (1 + F.exp(-total))

    def features(self) -> set[str]:
        """The features that some tree splits on."""
        return {f for tree in self.trees for f, c in ((tree[0], tree[1]), tree[2][:2], tree[3][:2]) if c < NEVER}


#: A cut that all values are below.
NEVER = 1 << 20


def _stump(X: np.ndarray, grad: np.ndarray, hess: np.ndarray, rows: np.ndarray) -> tuple[float, int, int, float, float]:
    """Best split of some rows: gain, feature, cut and the two leaf values (Newton steps)."""
    leaf = lambda r: -grad[r].sum() / (hess[r].sum() + 1.0)
    score = lambda r: grad[r].sum() ** 2 / (hess[r].sum() + 1.0)
    best = (0.0, 0, NEVER, leaf(rows), 0.0)
    for f in range(X.shape[1]):
        for c in np.unique(X[rows, f])[:-1]:
            low, high = rows[X[rows, f] <= c], rows[X[rows, f] > c]
            gain = score(low) + score(high) - score(rows)
            if gain > best[0] + 1e-12:
                best = (gain, f, int(c), leaf(low), leaf(high))
    return best


def boost(X: np.ndarray, positive: np.ndarray, total: np.ndarray, names: tuple[str, ...], trees: int = TREES, rate: float = RATE) -> Trees:
    """Gradient boosting with logistic loss on rows of features that stand for `total` examples each."""
    bias = float(np.log((positive.sum() + 1) / (total.sum() - positive.sum() + 1)))
    model, z, every = Trees(bias), np.full(len(X), bias), np.arange(len(X))
    for _ in range(trees):
        p = 1 / (1 + np.exp(-z))
        grad, hess = total * p - positive, total * p * (1 - p)
        _, f, c, _, _ = _stump(X, grad, hess, every)
        parts = []
        for rows in (every[X[:, f] <= c], every[X[:, f] > c]):
            if not len(rows):
                parts.append((names[0], NEVER, 0.0, 0.0))
                continue
            _, g, d, a, b = _stump(X, grad, hess, rows)
            parts.append((names[g], d, float(rate * a), float(rate * b)))
            z[rows] += np.where(X[rows, g] <= d, rate * a, rate * b)
        model.trees.append((names[f], c, *parts))
    return model


def predict(model: Trees, X: np.ndarray, names: tuple[str, ...]) -> np.ndarray:
    """What `Trees.column` computes, for rows on the driver."""
    z = np.full(len(X), model.bias)
    at = {name: i for i, name in enumerate(names)}
    for f, c, low, high in model.trees:
        part = [np.where(X[:, at[g]] <= d, a, b) for g, d, a, b in (low, high)]
        z += np.where(X[:, at[f]] <= c, *part)
    return 1 / (1 + np.exp(-z))


def train(cands: DataFrame, precision: float = PRECISION) -> dict[str, Trees]:
    """Trees for each kind, fitted to all candidates whose label is certain, of one half of the rows.

    The other half sets the threshold: the least score from 0.5 on at or above which so
    large a share of those that pass the check is personal data. How many of them pass by
    chance is told by those that fail and by CHANCE. A kind without examples of both
    labels, or without such a score, takes nothing beyond base spans.

    The table of feature rows is what reaches the driver. Its length is bounded by the
    values the features of a kind can take together, some 10^4, not by the corpus.
    """
    fold = (F.abs(F.xxhash64("id")) % 2).alias("fold")
    parts = []
    for k, kind in enumerate(KINDS):
        label = F.when(F.col("c.other") == 0, 1).when(F.col("c.valid") == 0, 0)
        values = F.array(*(F.col(f"c.{f}") for f in FEATURES[kind])).alias("x")
        parts.append(cands.select(fold, F.explode(kind).alias("c")).select("fold", F.lit(k).alias("kind"), values, label.alias("label")).where("label is not null"))
    every = parts[0]
    for part in parts[1:]:
        every = every.unionByName(part)
    rows = sorted((r.kind, tuple(r.x), r.fold, r.positive, r.total) for r in every.groupBy("kind", "fold", "x").agg(F.sum("label").alias("positive"), F.count(F.lit(1)).alias("total")).collect())
    models = {}
    for k, kind in enumerate(KINDS):
        mine, names = [r for r in rows if r[0] == k], FEATURES[kind]
        X = np.array([r[1] for r in mine], dtype=np.int64).reshape(-1, len(names))
        seen = np.array([r[2] for r in mine], dtype=int) == 0
        positive, total = (np.array([r[i] for r in mine], dtype=float) for i in (3, 4))
        models[kind] = Trees()
        # a half without examples of both labels learns from, or is judged on, all of them
        learn, check = (h if positive[h].sum() and (total - positive)[h].sum() else np.ones(len(mine), dtype=bool) for h in (seen, ~seen))
        if not positive.sum() or positive.sum() == total.sum():
            continue
        models[kind] = model = boost(X[learn], positive[learn], total[learn], names)
        p = predict(model, X, names)
        for level in sorted({*p[check & (positive > 0)].tolist()}):
            over, chance = check & (p >= level), CHANCE.get(kind, 0.5)
            by_chance = (total - positive)[over].sum() * chance / (1 - chance)
            if level >= 0.5 and positive[over].sum() - by_chance >= precision * positive[over].sum():
                model.threshold = float(level) - 1e-9
                break
    return models


def _joined(spans: Column) -> Column:
    ordered = F.array_sort(F.transform(spans, lambda x: F.struct(x["start"].alias("start"), x["kind"].alias("kind"), x["stop"].alias("stop"))))
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(ordered, lambda x: F.concat_ws(":", F.element_at(names, x["kind"] + 1), x["start"].cast("string"), x["stop"].cast("string"))), ",")


def _place(kind: Column, start: Column, stop: Column) -> Column:
    return F.struct(kind.alias("kind"), start.alias("start"), stop.alias("stop")).cast(PLACE)


def _apart(base: Column, good: Column) -> Column:
    """The candidates (struct p, kind, start, stop) that touch no base span: none that starts before their end ends after their start."""
    event = lambda at, last, p, x: F.struct(at.alias("at"), F.lit(last).alias("last"), p.alias("p"), x["kind"].alias("kind"), x["start"].alias("start"), x["stop"].alias("stop"))
    events = F.concat(F.transform(good, lambda x: event(x["stop"], 0, x["p"], x)), F.transform(base, lambda x: event(x["start"], 1, F.lit(0.0), x)))
    fields = "struct<p:double,kind:int,start:int,stop:int>"

    def step(end: Column, x: Column) -> Column:
        kept = F.array(F.struct(x["p"].alias("p"), x["kind"].alias("kind"), x["start"].alias("start"), x["stop"].alias("stop")).cast(fields))
        return F.struct(F.when(x["last"] == 1, F.greatest(end, x["stop"])).otherwise(end).alias("state"), F.when((x["last"] == 0) & (end <= x["start"]), kept).otherwise(F.array().cast(f"array<{fields}>")).alias("out"))

    return scan(F.sort_array(events), F.lit(-1), fields, step)


def _leftmost(good: Column) -> Column:
    """Of candidates, from left to right, those that touch none taken before; of one start the best, then the longest, goes first."""
    ordered = F.sort_array(F.transform(good, lambda x: F.struct(x["start"].alias("start"), (-x["p"]).alias("p"), (-x["stop"]).alias("stop"), x["kind"].alias("kind"))))

    def step(end: Column, x: Column) -> Column:
        free = x["start"] >= end
        return F.struct(F.when(free, -x["stop"]).otherwise(end).alias("state"), F.when(free, F.array(_place(x["kind"], x["start"], -x["stop"]))).otherwise(F.array().cast(f"array<{PLACE}>")).alias("out"))

    return scan(ordered, F.lit(0), PLACE, step)


def detect(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", precision: float = PRECISION) -> DataFrame:
    """One row for each input row: id, base and spans (arrays of kind, start, stop).

    `spans` holds the base spans and the candidates that pass the check and reach the
    threshold of their kind without touching a base span; of those that touch one
    another, the leftmost (ties: of the better score, then the longer). Null and empty
    texts have none; an empty table gives no rows; a kind without examples of both labels
    adds nothing. Repeated rows are scored alike. Other columns are left out.
    """
    rows = cut(candidates(df, id_col, text_col))
    models = train(rows, precision)

    def spans_of(kind: str) -> Column:
        number = F.lit(KINDS.index(kind))
        return F.transform(F.filter(kind, lambda x: x["other"] == 0), lambda x: _place(number, x["start"], x["stop"]))

    def taken(kind: str, model: Trees) -> Column:
        number, open_ = F.lit(KINDS.index(kind)), F.filter(kind, lambda x: (x["other"] == 1) & (x["valid"] == 1))
        scored = F.transform(open_, lambda x: F.struct(model.column(x).alias("p"), number.alias("kind"), x["start"].alias("start"), x["stop"].alias("stop")))
        return F.filter(scored, lambda x: x["p"] >= model.threshold)

    base = F.concat(*map(spans_of, KINDS))
    good = [taken(kind, model) for kind, model in models.items() if model.threshold <= 1]
    added = let(base, lambda b: F.concat(b, _leftmost(_apart(b, F.concat(*good))))) if good else base
    return rows.select(F.col("id").alias(id_col), base.alias("base"), added.alias("spans"))


def redact(text: Column, spans: Column) -> Column:
    """The text with each span replaced by [KIND]; overlapping spans are cut where the one before ends."""
    ordered = F.array_sort(F.transform(spans, lambda x: F.struct(x["start"].alias("start"), x["stop"].alias("stop"), x["kind"].alias("kind"))))
    names = F.array(*(F.lit(f"[{k.upper()}]") for k in KINDS))
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        lead = F.substring(text, acc["at"] + 1, F.greatest(x["start"] - acc["at"], F.lit(0)))
        fresh = x["stop"] > acc["at"]
        return F.struct(F.greatest(acc["at"], x["stop"]).alias("at"), F.when(fresh, F.concat(acc["out"], lead, F.element_at(names, x["kind"] + 1))).otherwise(acc["out"]).alias("out"))

    return F.aggregate(ordered, start, step, lambda acc: F.concat(acc["out"], F.substring(text, acc["at"] + 1, F.length(text))))


def digest(found_spans: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """Counts of base spans by kind, the hash of their list, and the list of all spans."""
    count = lambda k: F.size(F.filter("base", lambda x: x["kind"] == k)).cast("long")
    return found_spans.select(id_col, *(count(k).alias(f"n_{kind}") for k, kind in enumerate(KINDS)), F.sha2(_joined(F.col("base")).cast("binary"), 256).alias("base_sha256"), _joined(F.col("spans")).alias("spans"))
