"""State operators, set similarity and neighbourhood orders against plain replays."""

import random

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from recallfirst.operators import blocking, inference
from recallfirst.studies import REGISTRY


def test_similar_pairs_and_silver_equal_brute_force(spark):
    rng = random.Random(5)
    sets = {i: sorted(rng.sample(range(14), rng.randint(0, 6))) for i in range(70)}
    rows = spark.createDataFrame(list(sets.items()), "rec long, feats array<long>")
    close = lambda a, b: bool(a) and bool(b) and 2 * len(set(a) & set(b)) >= len(set(a) | set(b))
    want = {(i, j) for i in sets for j in sets if i < j and close(sets[i], sets[j])}
    assert {(r["u"], r["v"]) for r in blocking.similar_pairs(rows, 1, 2).collect()} == want
    owner = dict.fromkeys(sets)
    for i in owner:
        owner[i] = i
    for _ in sets:
        for i, j in want:
            owner[i] = owner[j] = min(owner[i], owner[j])
    assert {r["rec"]: r["entity"] for r in blocking.silver(rows).collect()} == owner


def test_met_pairs_are_distinct(spark):
    blocks = spark.createDataFrame([("a", 1), ("a", 2), ("b", 2), ("b", 1), ("b", 3)], "key string, rec long")
    assert sorted(tuple(r) for r in blocking.met_pairs(blocks).collect()) == [(1, 2), (1, 3), (2, 3)]


def test_a_question_counts_once_either_way_round(spark):
    log = spark.createDataFrame([(1, 4, 2, True), (2, 1, 3, False), (3, 2, 4, True)], "step long, u long, v long, label boolean")
    assert [tuple(r) for r in inference.counted(log).orderBy("question").collect()] == [(1, 2, 4, True), (2, 1, 3, False)]


def test_neighbourhood_in_its_order_finds_all_of_sorted_names(spark, small):
    got = entry.queries()["neighbourhood_curve_names"](spark, small).first()
    sizes = [r["count"] for r in spark.read.parquet(f"{small}/part.parquet").groupBy("p_name").count().collect()]
    assert got["positives"] == sum(c - 1 for c in sizes) and got["found"] == sum(c * (c - 1) // 2 for c in sizes)


def test_large_comparison_ends_at_the_same_matches(spark, small):
    ends = {k: entry.queries()[f"large_docs_{k}"](spark, small).agg(F.max("found")).first()[0] for k in ("likelihood", "hybrid_log")}
    assert ends["likelihood"] == ends["hybrid_log"] > 0


@pytest.mark.parametrize("name", [n for n in REGISTRY if n.startswith("jfk_") and "supplier" in REGISTRY[n][1]])
def test_places_over_all_suppliers(spark, tmp_path, name):
    """Two whole copies of the example and four or five records of a third."""
    for n in (16, 17):
        d = f"{tmp_path}/{n}"
        spark.range(n).withColumnRenamed("id", "s_suppkey").coalesce(1).write.parquet(f"{d}/supplier.parquet")
        f, sql = REGISTRY[name]
        got = f(spark, d)
        con = duckdb.connect()
        con.execute(f"CREATE VIEW supplier AS SELECT * FROM read_parquet('{d}/supplier.parquet/*.parquet')")
        rel = con.sql(sql)
        assert rel.columns == got.columns
        assert sorted(map(tuple, got.collect())) == sorted(rel.fetchall())
        assert got.count() > 2


def test_bad_case_of_size_order_broadcasts_no_curve(spark, small):
    """The ideal curve unfolds to as many rows as there are orders, which the planner does not see."""
    rows = entry.queries()["bad_case_size_order"](spark, small)
    assert rows.count() > 0 and "BroadcastExchange" not in rows._jdf.queryExecution().executedPlan().toString()


def test_counted_pairs_of_parts_are_all_blocked_pairs(spark, small):
    from recallfirst.workloads import counted_sims, labelled_sims

    for polylog in (False, True):
        want = labelled_sims(spark, small, polylog).groupBy("sim_ppm", "label").count()
        got = counted_sims(spark, small, polylog).select("sim_ppm", "label", "n")
        assert {tuple(r) for r in got.collect()} == {tuple(r) for r in want.collect()}


def test_block_log_equals_the_log_of_its_pairs(spark):
    from recallfirst.plans.strategies import block_log, run_log

    rng = random.Random(3)
    recs = [(i, rng.randrange(4) + 10 * (i % 3), i % 3) for i in range(40)] + [(99, 1, None)]
    rows = spark.createDataFrame(recs, "rec long, entity long, block long")
    pairs = [(u, v, 900_000, e, f) for u, e, b in recs for v, f, c in recs if u < v and b == c]
    want = run_log(spark.createDataFrame(pairs, "u long, v long, ppm long, entity_u long, entity_v long"), "likelihood_first")
    assert sorted(map(tuple, block_log(rows, 900_000).collect())) == sorted(map(tuple, want.collect()))


def test_merged_order_takes_every_pair_of_a_large_nation(spark, tmp_path):
    n = 50_000  # more than 10^9 pairs
    spark.range(n).selectExpr("id as c_custkey", "cast(7 as int) as c_nationkey").write.parquet(f"{tmp_path}/customer.parquet")
    assert tuple(entry.queries()["merged_order_nat"](spark, str(tmp_path)).first()) == (0, n - 1, n * (n - 1) // 2)


@pytest.mark.parametrize("chunk", [60, 3_000_000])
def test_block_similarities_equal_brute_force_and_shuffle_no_pair(spark, chunk):
    rng = random.Random(8)
    sets = {i: sorted(rng.sample(range(30), rng.randint(1, 12))) for i in range(60)}
    keys = {i: rng.sample("abcdefgh", rng.randint(0, 2)) for i in sets}
    want = {(i, j, len(set(sets[i]) & set(sets[j])) * 1_000_000 // len(set(sets[i]) | set(sets[j]))) for i in sets for j in sets if i < j and set(keys[i]) & set(keys[j])}
    blocks = spark.createDataFrame([(k, i) for i in sets for k in keys[i]], "key string, rec long")
    got = blocking.block_similarities(blocks, spark.createDataFrame(list(sets.items()), "rec long, feats array<long>"), chunk)
    assert sorted(map(tuple, got.collect())) == sorted(want)
    assert "Join" not in got._jdf.queryExecution().executedPlan().toString()
