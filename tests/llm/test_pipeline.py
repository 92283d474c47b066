import brute
import corpus_pipeline
import numpy as np
from pyspark.sql import functions as F

from paircover.llm import decontaminate, entries


def test_stages_on_a_planted_corpus(spark, tmp_path):
    rng = np.random.default_rng(9)
    text = lambda n: "\n".join(" ".join(f"w{rng.integers(3000)}" for _ in range(15)) for _ in range(n // 15))
    good = [(k, text(150)) for k in range(60)]
    junk = [(100 + k, " ".join(f"w{rng.integers(3000)}$$$" for _ in range(90))) for k in range(50)]
    items = [(k, text(30).replace("\n", " ")) for k in range(5)]
    leaks = [(200 + k, text(90) + "\nthen " + t + " so it goes") for k, t in items]
    copies = [(300, good[0][1]), (301, good[1][1].replace("w1", "v1", 1).replace("\n", " ")), (302, good[2][1].replace("\n", "  ", 2))]
    rows = good + junk + leaks + copies + [(400, None), (401, ""), (402, "short text")]
    spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(i, int(i < 100), 0) for i, _ in good + junk], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame(items, "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    sf = str(tmp_path)
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    seen = []
    for n, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, sf)
        if n < 4:
            assert out.columns == docs.columns
        out.write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        seen.append({r.doc_id for r in docs.select("doc_id").collect()})
    quality, lines, near, leaked, last = seen
    assert not quality & {*range(100, 150), 400, 401, 402} and len(quality & set(range(60))) >= 57
    assert 300 not in lines and quality - {300} <= lines | {300, 301, 302}
    assert 301 not in near and {i for i in lines if i < 300} == {i for i in near if i < 300}
    assert not leaked & set(range(200, 205)) and {i for i in near if i < 100} <= leaked and last == leaked


def test_one_row_of_a_group_stays(spark):
    rng = np.random.default_rng(1)
    a, b = (" ".join(f"w{x}" for x in rng.integers(500, size=60)) for _ in range(2))
    rows = [(3, b), (5, a), (5, b), (5, a), (6, a + " more"), (7, None), (7, " "), (7, None), (8, None), (None, a), (9, "three small words"), (10, "three small words")]
    docs = spark.createDataFrame([(i, t, 1, "x") for i, t in rows], "doc_id long, text string, digest int, first_id string")
    kept = corpus_pipeline.keep_one_of_near_duplicates(spark, docs, "")
    assert kept.columns == docs.columns
    got = sorted((r.doc_id or -1, r.text or "") for r in kept.collect())
    assert got == sorted([(3, b), (5, a), (7, ""), (7, " "), (8, ""), (-1, a), (9, "three small words")])


def test_every_operator_has_a_query():
    names = sorted(entries.queries(), key=lambda n: int(n[2:].split("_")[0]))
    assert [int(n[2:].split("_")[0]) for n in names] == list(range(1, 11))


def test_disclosure_query_examines_values_of_one_document(spark, tmp_path):
    rows = [(1, "Zorgon wrote\nfrom z@corp.example today"), (2, "Quibble called +1 555 123 4567"), (3, "Quibble\nand +1 555 123 4567 today")]
    rows += [(10 + k, f"today the weather number {k} and wrote from called") for k in range(40)]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    spans = {r.doc_id: r.spans for r in entries.op4_pii_disclosure(spark, str(tmp_path)).collect()}
    assert spans[1] == "term:0:6,email:18:32" and spans[2] == "term:0:7,phone:15:30" and spans[3] == "term:0:7,phone:12:27" and spans[10] == ""
