"""The pipeline against a plain version of its stages, and with odd inputs."""

import zlib
from collections import Counter

import corpus_pipeline
from basket_miner.llm import decontaminate, packing, quality_rules
from basket_miner.llm.token_counts import tokenizer_file

from .test_operators import SF, plain_components, shingles


def plain(docs, items):
    rules = quality_rules.LineRules()
    docs = {i: j[8].decode() for i, t in docs.items() for j in [quality_rules.judge((t or "").encode(), rules)] if j[7]}
    key = lambda line: line.strip(" \t\n\x0b\x0c\r").translate({c: c + 32 for c in range(65, 91)})
    counts = Counter(k for t in docs.values() for k in {key(x) for x in t.split("\n")} if k)
    docs = {i: "\n".join(x for x in t.split("\n") if counts[key(x)] < 10) for i, t in docs.items()}
    classes = plain_components({i: shingles(t) for i, t in docs.items()})
    docs = {i: t for i, t in docs.items() if classes[i] == i}
    norm = lambda t: b" " + b" ".join(decontaminate.clean(t)) + b" "
    return {i: t for i, t in docs.items() if not any(norm(x) in norm(t) for x in items)}


def test_pipeline(spark):
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    items = [r["text"] for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    want = plain(docs, items)
    rows = corpus_pipeline.run(spark, SF).collect()
    assert {r["doc_id"] for r in rows} == set(want)
    encode = packing.encoder(tokenizer_file("byte_bpe_50k.json"))
    for r in rows:
        ids = [*encode(want[r["doc_id"]]).tolist(), 0]
        assert r["doc_tokens"] == len(ids) and r["ids_crc32"] == zlib.crc32(b"".join(x.to_bytes(4, "little") for x in ids[r["start"] : r["start"] + r["length"]]))
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality rules", "line dedup", "n-gram Jaccard join", "benchmark decontamination", "packing"]


def test_stages_keep_columns(spark):
    good = " ".join(f"Some{i} words{i} number{i} end{i} here{i}." for i in range(20))
    rows = [(1, None, "en", "s", 0), (2, "", "en", None, 0), (3, good, "en", "s", 1), (4, good, None, "s", 1), (None, good + " tail end.", "en", "s", 1)]
    for data in (rows, rows[:0]):
        docs = spark.createDataFrame(data, "doc_id long, text string, lang string, source string, n_chars long")
        for _, stage in corpus_pipeline.STAGES[:-1]:
            out = stage(spark, docs, SF)
            assert out.schema.names == docs.schema.names and [f.dataType for f in out.schema] == [f.dataType for f in docs.schema]
            out.collect()
        corpus_pipeline.pack_sequences(spark, docs, SF).collect()
    near = corpus_pipeline.keep_one_of_near_copies(spark, spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long"), SF)
    assert {r["doc_id"] for r in near.collect()} == {1, 2, 3, None}
