"""The pipeline, stage by stage, against plain Python."""

import sys
from collections import Counter
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parents[2]))

import corpus_pipeline as pipe  # noqa: E402

from .test_operators import WORD, plain_best_fit, plain_classes, plain_quality  # noqa: E402


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = {r["doc_id"]: r for r in docs.collect()}
    steps = dict(pipe.STAGES)
    good = steps["quality rules"](spark, docs, sf).persist()
    assert good.columns == pipe.COLUMNS
    kept = {r["doc_id"] for r in good.collect()}
    for i, r in rows.items():
        n, _, symbols, _, repeat = plain_quality(r["text"])
        if n < 50 or repeat * 2 > n or symbols > n / 10:
            assert i not in kept
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    for i, q in labels.items():
        n, _, _, _, repeat = plain_quality(rows[i]["text"])
        if q == 1 and n >= 50 and repeat * 2 <= n:
            assert i in kept
    once = steps["near-duplicates"](spark, good, sf).persist()
    assert {r["doc_id"] for r in once.collect()} == set(plain_classes([(i, rows[i]["text"]) for i in kept]).values())
    clean = steps["secret scans"](spark, once, sf).persist()
    assert clean.count() == once.count() and clean.columns == pipe.COLUMNS
    assert all(len(r["text"]) == r["n_chars"] for r in clean.collect())
    changed = {r["doc_id"] for r in clean.collect() if r["text"] != rows[r["doc_id"]]["text"]}
    for r in clean.where("doc_id in (%s)" % ",".join(map(str, [-1, *changed]))).collect():
        assert "[SECRET]" in r["text"]
    mixed = steps["mixing sources"](spark, clean, sf).persist()
    assert mixed.columns == pipe.COLUMNS
    times = Counter(r["doc_id"] for r in mixed.collect())
    assert max(times.values()) <= 3 and set(times) <= {r["doc_id"] for r in clean.collect()}
    words = lambda df: sum(len(WORD.findall(r["text"])) for r in df.collect())
    assert abs(words(mixed) - words(clean)) < 0.03 * words(clean)
    packed = steps["best-fit packing"](spark, mixed, sf).toPandas()
    assert packed["sequence_id"].nunique() == plain_best_fit(packed["length"].tolist(), 2048)
    assert Counter(packed[packed["piece"] == 0]["doc_id"]) == times


def test_run(spark, sf):
    assert pipe.run(spark, sf).count() > 0
