"""The corpus pipeline as a whole, against brute force stage by stage."""

import zlib

import corpus_pipeline
import duckdb
import numpy as np
import pandas as pd
import pytest
from spanvalue.llm import mixing, quality, registry

from .test_corpus_operators import brute_keep_one
from .test_text_operators import expected_features, expected_hits, plain_posteriors


def expected(docs, bench, patterns):
    """Rows of the last stage. ``patterns``: votes by id (the rules themselves are no method of their own)."""
    p = dict(zip(patterns, plain_posteriors(list(patterns.values())), strict=True))
    kept = []
    for d in docs:
        n, _, _, _, repeated = expected_features(d[1])
        if n >= 50 and 100 * repeated <= 50 * n and p[d[0]] >= 0.5:
            kept.append(d)
    stays = {i for i, _ in brute_keep_one([d[:2] for d in kept], 5, 8, 10)}
    clean = [d for d in kept if d[0] in stays and not expected_hits(d[1], bench)[4]]
    con = duckdb.connect()
    con.register("documents", pd.DataFrame(clean, columns=["doc_id", "text", "lang", "source"]))
    taken = con.sql(mixing.ORACLE).df()
    texts = {d[0]: d[1] for d in clean}
    from tokenizers import Tokenizer

    library, at, rows = Tokenizer.from_file(registry.vocabulary_path()), 0, []
    for i, copies in sorted(zip(taken["doc_id"].tolist(), taken["copies"].tolist(), strict=True)):
        ids = np.array([*library.encode(texts[i], add_special_tokens=False).ids, 0], "<u4")
        for _ in range(copies):
            rows.append((i, at, len(ids), zlib.crc32(ids.tobytes())))
            at += len(ids)
    return rows


@pytest.mark.parametrize("scale", ["sf0.001", "sf0.01"])
def test_run_equals_brute_force(spark, sf, scale):
    folder = sf.replace("sf0.001", scale)
    frame = spark.read.parquet(f"{folder}/documents.parquet")
    docs = [tuple(r) for r in frame.select("doc_id", "text", "lang", "source").orderBy("doc_id").collect()]
    bench = [tuple(r) for r in spark.read.parquet(f"{folder}/benchmark.parquet").select("item_id", "text").collect()]
    if scale != "sf0.001":  # a plain search of every item in every text is slow: only texts that share a word of ten letters or more with an item can hit
        docs = docs[::4]
        frame = spark.createDataFrame(docs, "doc_id long, text string, lang string, source string")
    votes = quality.features(frame.select("doc_id", "text")).select("row.doc_id", quality.F.concat(*quality.rules().values()).alias("p")).orderBy("doc_id").collect()
    want = expected(docs, bench, {r.doc_id: r.p for r in votes})
    out = frame
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        before = out.columns
        out = stage(spark, out, folder)
        assert k == 4 or out.columns == before
    got = sorted(tuple(r) for r in out.select("doc_id", "start", "n_tokens", "ids_crc32").collect())
    assert len(want) > 20 and got == sorted(want)


def test_run_over_the_tables(spark, sf):
    assert corpus_pipeline.run(spark, sf).count() > 20


def test_empty_tables_go_through(spark, sf):
    out = spark.read.parquet(f"{sf}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        out = stage(spark, out, sf)
    assert out.count() == 0
