"""The pipeline's stages against brute force on a small corpus, and the queries' registration."""

from collections import Counter

from pyspark.sql import functions as F
from test_operators import WORD, brute_hits, brute_measures, brute_personal, similar_groups

import __spark_entry__ as entry
import corpus_pipeline


def write_tables(spark, docs, rows, folder):
    docs.select("doc_id", "text", "lang", "source", "n_chars").write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(0, 1, 0), (1, 0, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    spark.createDataFrame([(1, " ".join(rows[2][1].split()[:12])), (2, "not there at all")], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")


def test_stages(spark, docs, rows, tmp_path):
    folder = str(tmp_path)
    write_tables(spark, docs, rows, folder)
    items = [(1, " ".join(rows[2][1].split()[:12])), (2, "not there at all")]
    now = spark.read.parquet(f"{folder}/documents.parquet")
    columns = now.columns
    # too few labels: the base rules alone decide
    left = [(d, t, s) for d, t, _, s, *_ in rows if (m := brute_measures(t))[0] >= 10 and 100 * m[4] <= 20 * m[0]]
    kept = None
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, now, folder).write.parquet(f"{folder}/out/{i}")
        now = spark.read.parquet(f"{folder}/out/{i}")
        have = Counter((r.doc_id, r.text) for r in now.collect())
        if i < 4:
            assert now.columns == columns
        if i == 0:
            assert have == Counter((d, t) for d, t, _ in left)
        if i == 1:
            groups = similar_groups([t for _, t, _ in left])
            best = {}
            for g, (d, t, _) in zip(groups, left, strict=True):
                best[g] = min(best.get(g, 1 << 63), 1 << 63 if d is None else d)
            assert Counter((1 << 63 if d is None else d) for d, _ in have) == Counter(best.values())
            assert set(have) <= {(d, t) for d, t, _ in left}
            kept = have
        if i == 2:
            kept = Counter({k: n for k, n in kept.items() if brute_hits(k[1], items)[1] == 0})
            assert have == kept
        if i == 3:
            assert Counter(d for d, _ in have) == Counter(d for d, _ in kept)
            assert all((d, t) in have for d, t in kept if not brute_personal(t))
            assert not any(brute_personal(t) for _, t in have)
            assert now.where(F.col("n_chars") != F.length("text")).count() == 0
        if i == 4:
            assert now.where("copies < 1").count() == 0
            for r in now.groupBy("source").agg(F.sum("taken").alias("n"), F.max("target").alias("t"), F.max("size").alias("m")).collect():
                assert abs(r.n - r.t) <= r.m
            assert all(r.size == len(WORD.findall(r.text)) for r in now.collect())


def test_registered(spark, docs, rows, tmp_path):
    names = entry.queries()
    for n in range(1, 11):
        assert sum(x.startswith(f"op{n}_") for x in names) == 1
    assert "pipeline" in names and corpus_pipeline.ORACLE_SQL is None
    write_tables(spark, docs, rows, str(tmp_path))
    for name in names:
        if name.startswith("op"):
            df = names[name](spark, str(tmp_path))
            assert df.count() == len(rows), name
    assert corpus_pipeline.run(spark, str(tmp_path)).count() > 0
