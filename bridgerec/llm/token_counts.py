"""Token counts: Arrow functions that return lengths only.

Batches that reach a worker are bounded by bytes as well as by rows (see
``bounded_batches``), and work on one goes in slices of equal bytes; long texts
are cut at safe boundaries (see ``tokens``), so no library call gets more than
one piece between two white spaces.

Defined results: null or empty text has 0 bytes and 0 tokens; repeated rows
each get a row; input columns named like outputs are replaced.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from .common import bounded_batches, drained, extended, table, text_view, without
from .tokens import json_encoder

LIMIT = 1024


def count_tokens(df: DataFrame, text: str = "text", tokenizer: str = "byte_bpe_50k.json", limit: int = LIMIT) -> DataFrame:
    """``df`` without its text, plus n_bytes, n_tokens, over_limit."""
    df = without(df, ["n_bytes", "n_tokens", "over_limit"])
    rest = df.drop(text)
    keep, schema = rest.columns, extended(rest, "n_bytes long, n_tokens long, over_limit boolean")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = json_encoder(tokenizer)
        for b in drained(batches):
            col = b.column(b.schema.get_field_index(text))
            n = enc.counts(col)
            size = np.diff(text_view(col)[1])
            arrays = [b.column(b.schema.get_field_index(c)) for c in keep] + [pa.array(size), pa.array(n), pa.array(n > limit)]
            yield pa.RecordBatch.from_arrays(arrays, [*keep, "n_bytes", "n_tokens", "over_limit"])

    return bounded_batches(df).mapInArrow(run, schema)


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text"))
