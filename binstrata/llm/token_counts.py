"""Token counts of sections: whole texts are encoded once, tokens then go to sections by their offsets.

Tokens have character spans (the characters their bytes touch). Spans and sections are
both ordered, so their interval join is two binary searches for each section. A token
over a boundary goes by one of three rules:

* `start`: to the section that holds its first character;
* `majority`: to the section that holds more than half of its characters, and at exactly
  half to the one that holds its first;
* `split`: to all sections it touches, by their share of its characters.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from binstrata.llm.bpe import Codec, Tokenizer
from binstrata.llm.common import slices

RULES = ("start", "majority", "split")
SECTIONS = "array<struct<name:string,start:int,stop:int>>"


def token_spans(codec: Codec, text: str) -> tuple[np.ndarray, np.ndarray]:
    """First characters and ends of a text's tokens, both ascending."""
    ids = np.frombuffer(codec.encode(text), dtype="<u4").astype(np.int64)
    ends = np.cumsum(codec.length[ids])
    starts = ends - codec.length[ids]
    if len(ends) and ends[-1] != len(text):  # some characters have several bytes
        leads = (np.frombuffer(text.encode("utf-8"), dtype=np.uint8) & 0xC0) != 0x80
        char = np.cumsum(leads) - 1
        starts, ends = char[starts], char[ends - 1] + 1
    return starts, ends


def allocate(starts: np.ndarray, ends: np.ndarray, low: np.ndarray, high: np.ndarray, rule: str) -> tuple[np.ndarray, np.ndarray]:
    """Tokens of each section [low, high) and how many of those it touches go over an edge of it."""
    first = np.searchsorted(ends, low, side="right")
    last = np.maximum(np.searchsorted(starts, high, side="left"), first)
    last = np.where(high > low, last, first)
    counts, crossing = np.zeros(len(low)), np.zeros(len(low), dtype=np.int64)
    for i, (a, b, s, e) in enumerate(zip(first.tolist(), last.tolist(), low.tolist(), high.tolist(), strict=True)):
        begin, end = starts[a:b], ends[a:b]
        over = (begin < s) | (end > e)
        crossing[i] = over.sum()
        counts[i] = b - a - crossing[i]
        begin, end = begin[over], end[over]
        inside, size = np.minimum(end, e) - np.maximum(begin, s), end - begin
        if rule == "start":
            counts[i] += ((begin >= s) & (begin < e)).sum()
        elif rule == "majority":
            counts[i] += ((2 * inside > size) | ((2 * inside == size) & (begin >= s) & (begin < e))).sum()
        else:
            counts[i] += (inside / size).sum()
    return counts, crossing


def lines(text: str) -> list[tuple[None, int, int]]:
    """A text's lines with the line feed that ends them; an empty text is one empty line."""
    out, at = [], 0
    for line in text.split("\n"):
        stop = min(at + len(line) + 1, len(text))
        if stop > at or not out:
            out.append((None, at, stop))
        at = stop
    return out


def with_fields(df: DataFrame, columns: list[str], separator: str = "\n", text: str = "text_of_fields", sections: str = "sections") -> DataFrame:
    """Add the columns' texts as one text, and where each lies in it; null fields are empty."""
    parts = [F.coalesce(df[c].cast("string"), F.lit("")) for c in columns]
    whole: Column = F.concat_ws(separator, *parts)
    at, spans = F.lit(0), []
    for name, part in zip(columns, parts, strict=True):
        spans.append(F.struct(F.lit(name).alias("name"), at.alias("start"), (at + F.length(part)).alias("stop")))
        at = at + F.length(part) + len(separator)
    return df.withColumns({text: whole, sections: F.array(*spans).cast(SECTIONS)})


def section_tokens(df: DataFrame, tokenizer: Tokenizer, id_col: str = "doc_id", text_col: str = "text", sections_col: str | None = None, rule: str = "start") -> DataFrame:
    """Rows (id, section, name, start, stop, tokens, crossing, text_tokens): each section of each row.

    Sections are numbered from 0; without `sections_col` they are the text's lines.
    `tokens` is a double, whole but for `split`; `crossing` counts tokens that reach over
    the section's edges and `text_tokens` all tokens of the text. Each section counts by
    itself, so where sections overlap, tokens may count twice; null sections count as
    none and bounds outside the text as its ends. Null texts are empty; rows without
    sections get one row with section -1 over the whole text. Repeated rows stay repeated.
    """
    if rule not in RULES:
        raise ValueError(f"rule must be one of {RULES}")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = tokenizer.codec()
        for part in slices(batches):
            columns: list[list] = [[] for _ in range(7)]
            owner = []
            given = part.column(2).to_pylist() if sections_col else [None] * part.num_rows
            for row, (text, mine) in enumerate(zip(part.column(1).to_pylist(), given, strict=True)):
                text = text or ""
                if sections_col:
                    mine = [(x["name"], *(min(max(x[k] or 0, 0), len(text)) for k in ("start", "stop"))) for x in mine or [] if x]
                else:
                    mine = lines(text)
                number = 0
                if not mine:
                    mine, number = [(None, 0, len(text))], -1
                starts, ends = token_spans(codec, text)
                low, high = (np.array([x[k] for x in mine], dtype=np.int64) for k in (1, 2))
                counts, crossing = allocate(starts, ends, low, high, rule)
                owner += [row] * len(mine)
                for column, values in zip(columns, (range(number, number + len(mine)), [x[0] for x in mine], low.tolist(), high.tolist(), counts.tolist(), crossing.tolist(), [len(starts)] * len(mine)), strict=True):
                    column.extend(values)
            kinds = (pa.int32(), pa.string(), pa.int32(), pa.int32(), pa.float64(), pa.int64(), pa.int64())
            yield pa.record_batch([part.column(0).take(pa.array(owner, pa.int32())), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=["id", "section", "name", "start", "stop", "tokens", "crossing", "text_tokens"])

    kind = dict(df.dtypes)[id_col]
    wanted = [df[id_col].alias("id"), df[text_col].cast("string").alias("t")] + ([df[sections_col].cast(SECTIONS).alias("s")] if sections_col else [])
    out = df.select(*wanted).mapInArrow(run, f"id {kind}, section int, name string, start int, stop int, tokens double, crossing long, text_tokens long")
    return out.withColumnRenamed("id", id_col)
