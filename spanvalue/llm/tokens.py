"""Token counts by heap-and-linked-list byte-pair merging.

Null and empty texts have no tokens; repeated rows are counted alike; a very long text is
counted chunk by chunk; ids may be of any type; extra columns are ignored; an empty table
gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import TokenCounter

_COUNTERS: dict[str, TokenCounter] = {}


def counter(path: str) -> TokenCounter:
    """One counter per worker process, with its caches."""
    if path not in _COUNTERS:
        _COUNTERS[path] = TokenCounter(path)
    return _COUNTERS[path]


def token_counts(docs: DataFrame, vocabulary: str, key: str = "doc_id", text: str = "text", limit: int = 512) -> DataFrame:
    """Per document: key, n_bytes, n_tokens, over_limit. ``vocabulary``: path of a byte-level vocabulary in JSON, readable on every executor."""
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(vocabulary).count
        for b in batches:
            sizes, tokens = [], []
            for t in b.column(1):
                t = t.as_py() or ""
                sizes.append(len(t.encode()))
                tokens.append(count(t))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sizes, pa.int64()), pa.array(tokens, pa.int64()), pa.array([n > limit for n in tokens], pa.bool_())], ["key", "n_bytes", "n_tokens", "over_limit"])

    made = docs.select(F.col(f"`{key}`"), F.col(f"`{text}`")).mapInArrow(run, f"key {kind}, n_bytes long, n_tokens long, over_limit boolean")
    return made.withColumnRenamed("key", key)
