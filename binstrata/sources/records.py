"""Fixed-width binary particle records: eight 4-byte values and a 4-byte tag in 36 bytes."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession

#: The record's fields, little-endian.
RECORD = np.dtype([(c, "<f4") for c in ("X", "Y", "Z", "VX", "VY", "VZ", "MASS", "PHI")] + [("TAG", "<u4")])
SCHEMA = "file string, row long, X float, Y float, Z float, VX float, VY float, VZ float, MASS float, PHI float, TAG long"


def read_records(spark: SparkSession, path: str) -> DataFrame:
    """One row a record, with its file and place in it; a file that ends inside a record is an error."""

    def unpack(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            for name, content in zip(part["path"], part["content"], strict=True):
                records = np.frombuffer(content, dtype=RECORD)
                out = pd.DataFrame({c: records[c] for c in RECORD.names}).astype({"TAG": "int64"})
                out.insert(0, "file", name)
                out.insert(1, "row", np.arange(len(records)))
                yield out

    return spark.read.format("binaryFile").load(path).select("path", "content").mapInPandas(unpack, SCHEMA)
