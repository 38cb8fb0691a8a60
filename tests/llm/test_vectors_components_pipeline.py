import math
import random
import tracemalloc

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from hopindex.llm import decontaminate, exact_topk
from hopindex.llm.components import components
from hopindex.llm.fm_index import FMIndex, suffix_array
from hopindex.llm.ngram_lm import Store


def test_a_shard_is_searched_in_little_memory():
    """Words of one text at a time, and places of 32 bits: 50 bytes a word of this shard, where 91 were taken."""
    rng = random.Random(4)
    vocabulary = [b"w%04d" % k for k in range(3000)]
    texts = [b" ".join(rng.choices(vocabulary, k=400)) for _ in range(500)]
    phrases = decontaminate.Phrases([(1, b" ".join(texts[7].split()[20:50]).decode())], 13)
    tracemalloc.start()
    try:
        counts, spans, items = decontaminate.search(texts, phrases)
        most = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert counts.tolist() == [400] * 500 and spans[7] == [(20, 50)] and items[7] == [1] and sum(map(len, spans)) == 1
    assert most < 60 * counts.sum()


def test_stages_send_small_batches(spark):
    """1,000 rows of 20,000 bytes came as one batch."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(key, None)
    spark.conf.unset(key)
    try:
        docs = spark.range(0, 1000, 1, 1).select(F.col("id").alias("doc_id"), F.repeat(F.lit("ab "), 6667).alias("text"), F.lit("en").alias("lang"), F.lit("a").alias("source"), F.lit(1).cast("long").alias("n_chars"))
        corpus_pipeline.language_stage(spark, docs.limit(1), "")

        def sizes(batches):
            import pyarrow as pa

            for b in batches:
                yield pa.RecordBatch.from_arrays([pa.array([b.num_rows]), pa.array([b.nbytes])], ["n", "bytes"])

        found = docs.mapInArrow(sizes, "n long, bytes long").collect()
        assert sum(r["n"] for r in found) == 1000 and max(r["bytes"] for r in found) < 7_000_000
        spark.conf.set(key, "1m")
        corpus_pipeline.language_stage(spark, docs.limit(1), "")
        assert spark.conf.get(key) == "1m"
    finally:
        spark.conf.set(key, before) if before is not None else spark.conf.unset(key)


def test_suffix_array_and_index():
    rng = random.Random(2)
    for _ in range(200):
        docs = [[rng.randint(1, 3) for _ in range(rng.randint(0, 12))] for _ in range(rng.randint(1, 5))]
        text = np.array([x for d in docs for x in [*d, 0]])
        ends = np.cumsum(text == 0)
        ranked = np.where(text == 0, ends - 1, text + ends[-1])
        order = suffix_array(ranked)
        assert order.tolist() == sorted(range(len(text)), key=lambda i: ranked[i:].tolist())
        index = FMIndex(text, 4, sample=3)
        phrase = [rng.randint(1, 3) for _ in range(rng.randint(1, 4))]
        low, high = index.find(np.array([phrase]), np.array([len(phrase)]))
        places = sorted(index.locate(low, high)[1].tolist())
        assert places == [i for i in range(len(text)) if text[i : i + len(phrase)].tolist() == phrase]


def _brute(rows, k):
    out = []
    for q, v in rows:
        if q % 100 == 0:
            scores = sorted(((-sum(a * b for a, b in zip(v, w, strict=True)), i) for i, w in rows if i != q))[:k]
            out += [(q, r + 1, i, -s) for r, (s, i) in enumerate(scores)]
    return out


@pytest.mark.parametrize("shard,block", [(50, 4096), (20_000, 2)])
def test_top_k(spark, shard, block):
    rng = random.Random(7)
    good = [(i, [rng.choice((-1.5, -0.25, 0.0, 0.1, 2.0)) for _ in range(6)]) for i in range(420)]
    good += [(1000 + i, [0.5] * 6) for i in range(150)]  # a vector that many rows share: ties by id
    bad = [(2000, None), (2100, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (2200, [math.nan] * 6), (2300, [math.inf] * 6), (None, [1.0] * 6)]
    table = spark.createDataFrame(good + bad, "vec_id long, embedding array<double>").withColumn("v", F.lit("clash")).withColumn("score", F.lit(1))
    rows = exact_topk.integers(table)
    found = exact_topk.top_k(rows, rows.filter("vec_id % 100 = 0"), shard=shard, block=block)
    whole = [(i, [math.floor(1024 * x) for x in v]) for i, v in good]
    assert sorted(map(tuple, found.select("query_id", "rank", "vec_id", "score").collect())) == sorted(_brute(whole, 10))


def test_top_k_of_few_or_large(spark):
    table = spark.createDataFrame([(0, [1e6, 1.0]), (1, [-1e6, 2.5]), (2, [1e6, 1.5e6]), (3, [1e300, 0.0])], "vec_id long, embedding array<double>")
    rows = exact_topk.integers(table)
    whole = [(0, [1024 * 10**6, 1024]), (1, [-1024 * 10**6, 2560]), (2, [1024 * 10**6, 1536 * 10**6])]
    assert sorted(map(tuple, exact_topk.top_k(rows, rows.filter("vec_id = 0")).collect())) == sorted(_brute(whole, 10))
    # Large vectors are scored as whole numbers; what no long can hold has no row. Lengths that differ never meet.
    table = spark.createDataFrame([(0, [1.0, 0.0]), (1, [3e6, 0.0]), (2, [2.0, 1e300]), (3, [-1e18, 7.5]), (100, [2.0**60, 0.0]), (200, []), (4, []), (5, [1.0])], "vec_id long, embedding array<double>")
    rows = exact_topk.integers(table)
    got = sorted(map(tuple, exact_topk.top_k(rows, rows.filter("vec_id % 100 = 0")).collect()))
    assert got == [(0, 1, 1, 1024 * 1024 * 3 * 10**6), (0, 2, 2, 2 * 1024**2), (200, 1, 4, 0)]
    assert exact_topk.top_k(rows.limit(0), rows.limit(0)).count() == 0


def test_ball_tree_prunes():
    rng = np.random.default_rng(3)
    rows = np.concatenate([rng.normal(c, 1, (500, 8)) for c in (0, 200, -200)]).round()
    tree = exact_topk.BallTree(np.arange(len(rows)), rows)
    best, _, scored = tree.search(rows[600:601], np.array([600]), 5, np.array([-np.inf]))
    scores = rows @ rows[600]
    assert sorted(best[0].tolist()) == sorted(np.delete(scores, 600))[-5:] and scored < len(rows) / 2
    asked = rng.normal(0, 300, (40, 8)).round()
    best, ids, _ = tree.search(asked, np.full(40, -1), 5, np.full(40, -np.inf))
    for q, s, i in zip(asked, best, ids, strict=True):
        assert list(zip(s.tolist(), i.tolist(), strict=True)) == sorted(((int(x), k) for k, x in enumerate(rows @ q)), key=lambda x: (-x[0], x[1]))[:5]


def test_components(spark):
    rng = random.Random(3)
    links = [(i, i + 1) for i in range(40)] + [(100 + rng.randint(0, 60), 100 + rng.randint(0, 60)) for _ in range(40)] + [(300, i) for i in range(301, 330)] + [(5, 5), (1, 0)]
    root = {}
    for a, b in links:
        root.setdefault(a, a)
        root.setdefault(b, b)
    for _ in root:
        for a, b in links:
            root[a] = root[b] = min(root[a], root[b])
    frame = spark.createDataFrame(links + [(None, 3)], "a long, b long")
    for per_task in (7, 1000):
        got = {r["node"]: r["root"] for r in components(frame, per_task).collect()}
        assert got == {k: v for k, v in root.items() if k != v}
    assert components(frame.limit(0)).count() == 0


def test_store(tmp_path):
    s = Store(f"file://{tmp_path}/s")
    s.write("x", np.arange(5, dtype=np.uint64))
    s.write("none", np.zeros(0, np.uint32))
    assert isinstance(s.read("x", np.uint64), np.memmap) and s.read("x", np.uint64).tolist() == [0, 1, 2, 3, 4] and len(s.read("none", np.uint32)) == 0


COLUMNS = list(corpus_pipeline.DOCUMENT_COLUMNS)


@pytest.mark.parametrize("name,stage", corpus_pipeline.STAGES)
def test_stages_on_odd_tables(spark, name, stage, tmp_path):
    sf = str(tmp_path)
    spark.createDataFrame([(1, "one two three four five six seven"), (2, None)], "item_id long, text string").write.parquet(f"{sf}/benchmark.parquet")
    rows = [(1, "plain words that stand here", "en", "a", 27), (1, "plain words that stand here", "en", "a", 27), (2, None, None, None, None), (3, "", "en", "a", 0), (None, "more words than none", "en", None, 20), (4, "see one two three four five six seven now", None, "b", 41), (5, "mail bob@ex.com", "en", "b", 15)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").withColumn("found", F.lit(1)).withColumn("copies", F.lit("clash"))
    out = stage(spark, docs, sf)
    got = out.collect()
    assert set(COLUMNS) <= set(out.columns)
    texts = {r["text"] for r in got}
    if name == "language ID":
        assert None not in texts and "" not in texts and "plain words that stand here" in texts
    if name == "MinHash near-dedup":
        assert sum(r["doc_id"] == 1 for r in got) == 1 and len(got) == len(rows) - 1
    if name == "benchmark decontamination":
        assert {r["doc_id"] for r in got} == {1, 2, 3, None, 5}
    if name == "PII":
        assert "mail [EMAIL]" in texts and len(got) == len(rows) and {r["doc_id"]: r["n_chars"] for r in got}[5] == 12
    if name == "mixing sources to target weights":
        assert all(r["copies"] in (1, 2) for r in got) and "" not in texts
    assert stage(spark, docs.limit(0), sf).count() == 0


def test_pipeline_drops_what_it_should(spark):
    out = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    ids = {r["doc_id"] for r in out.collect()}
    assert 0 < len(ids) < docs.count() and out.groupBy("doc_id").count().filter("count > 1").isEmpty()
