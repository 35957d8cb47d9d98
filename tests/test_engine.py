"""Plans: components, component-parallel order, set form, rounds, measures and plan shapes."""

import random

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from recallfirst.operators import blocking, inference, metrics
from recallfirst.operators.components import connected
from recallfirst.plans.likelihood_set import likelihood_set
from recallfirst.plans.ranking import global_rank, running_sum
from recallfirst.plans.rounds import batched_rounds
from recallfirst.plans.strategies import ordered_log, run_log
from recallfirst.sources import tables as T
from recallfirst.workloads import noisy_pairs


def test_components_of_chains_stars_and_loops(spark):
    edges = [(i, i + 1) for i in range(1, 40)] + [(100, x) for x in range(101, 130)] + [(7, 7), (200, 201), (201, 200)]
    got = {r["node"]: r["component"] for r in connected(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert {got[i] for i in range(1, 41)} == {1}
    assert {got[i] for i in range(100, 130)} == {100}
    assert got[201] == got[200] == 200
    assert connected(spark.createDataFrame([], "u long, v long")).count() == 0


def test_rank_and_running_sum(spark):
    rows = spark.range(500).select((F.col("id") * 37 % 501).alias("x"))
    got = {r["x"]: r["rank"] for r in global_rank(rows, [F.col("x")]).collect()}
    assert sorted(got, key=got.get) == sorted(got) and set(got.values()) == set(range(1, 501))
    t = spark.range(1, 101).select(F.lit(0).alias("k"), F.col("id").alias("t"), F.lit(2).alias("v"))
    assert {r["t"]: r["s"] for r in running_sum(t, ["k"], "t", "v", "s", block=7).collect()} == {i: 2 * i for i in range(1, 101)}


def many_components(spark, seed):
    rng = random.Random(seed)
    rows = []
    for c in range(5):
        ids = range(c * 10, c * 10 + rng.randint(2, 7))
        entity = {i: c * 10 + rng.randint(0, 2) for i in ids}
        rows += [(u, v, rng.randint(1, 1_000_000), entity[u], entity[v]) for u in ids for v in ids if u < v]
    return spark.createDataFrame(rows, "u long, v long, ppm long, entity_u long, entity_v long")


@pytest.mark.parametrize("strategy,kw", [("likelihood_first", {}), ("benefit_edge", {"window": None}), ("hybrid", {"window": 1, "tau": "log", "theta": 0.3})])
def test_component_parallel_equals_one_group(spark, strategy, kw):
    pairs = many_components(spark, 3)
    one = [(r["u"], r["v"]) for r in run_log(pairs, strategy, single=True, ask="best_pair", **kw).orderBy("local_step").collect()]
    many = [(r["u"], r["v"]) for r in ordered_log(run_log(pairs, strategy, ask="best_pair", **kw)).orderBy("step").collect()]
    assert one == many


def test_likelihood_set_is_what_the_order_asks(spark, small):
    pairs = noisy_pairs(spark, small, "mini_skew", "band").filter("run <= 2").drop("run")  # ties by ids
    log = run_log(pairs, "likelihood_first", single=True, ask="best_pair")
    assert {tuple(r) for r in log.select("u", "v", "label").collect()} == {tuple(r) for r in likelihood_set(pairs).select("u", "v", "label").collect()}


def test_likelihood_set_of_copies_equals_the_operator(spark, small):
    got = __import__("__spark_entry__").queries()["likelihood_set_skew"](spark, small)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and "Generate" not in plan  # pairs leave no task
    want = likelihood_set(noisy_pairs(spark, small, "skew", "mild"))
    rows = [tuple(r) for r in got.select("u", "v", "ppm", "label").collect()]
    assert len(rows) == len(set(rows)) and set(rows) == {tuple(r) for r in want.select("u", "v", "ppm", "label").collect()}


def test_average_of_runs_makes_its_pairs_where_they_are_played(spark, small):
    from recallfirst.operators import metrics
    from recallfirst.workloads import played

    got = __import__("__spark_entry__").queries()["average_runs_equal"](spark, small)
    assert "Generate" not in got._jdf.queryExecution().executedPlan().toString()
    want = metrics.average_runs(metrics.recall_curve(played(spark, small, "equal", "ideal", "benefit_edge", {"window": "n"})))
    assert {tuple(r) for r in got.collect()} == {tuple(r) for r in want.collect()}


def test_rounds_find_every_match(spark, small):
    pairs, gold = noisy_pairs(spark, small, "mini_equal", "mild").filter("run < 4"), T.profile_gold(spark, small, "mini_equal").filter("run < 4")
    log = batched_rounds(pairs.select("u", "v", "ppm"), gold, max_rounds=8)
    assert log.agg(F.sum("gain")).first()[0] == metrics.profile(gold).first()["matches"]
    assert log.groupBy("u", "v").count().filter("count > 1").count() == 0


def test_rounds_end_when_no_pair_is_open(spark, small):
    """Every two hosts of a block are told apart, however many a block has; a bound that leaves pairs open says so."""
    gold = T.gold(spark, small, "host").withColumn("entity", F.crc32(F.col("entity").cast("binary")))
    hosts = gold.groupBy((F.col("entity") % 7).alias("key")).agg(F.count_distinct("entity").alias("k"))
    log = entry.queries()["rounds_benefit_host"](spark, small)
    asked = inference.from_gold(log.filter("not label").select("u", "v"), gold)
    told = asked.select(F.least("entity_u", "entity_v"), F.greatest("entity_u", "entity_v")).distinct().count()
    assert told == sum(r["k"] * (r["k"] - 1) // 2 for r in hosts.collect())
    three = spark.createDataFrame([(0, 0), (1, 1), (2, 2)], "rec long, entity long")
    with pytest.warns(UserWarning, match="still open"):
        batched_rounds(spark.createDataFrame([(0, 1, 5), (0, 2, 4), (1, 2, 3)], "u long, v long, ppm long"), three, max_rounds=1)


def test_rounds_over_hosts_leave_no_block_out(spark, small, monkeypatch):
    """A block beyond 10^9 pairs is played like any other; without a budget every block of two or more stays."""
    from recallfirst import workloads
    from recallfirst.operators import blocking

    budgets, within = [], blocking.within_budget
    monkeypatch.setattr(workloads.blocking, "within_budget", lambda blocks, budget, *x: budgets.append(budget) or within(blocks, budget, *x))
    entry.queries()["rounds_benefit_host"](spark, small)
    assert budgets == [None]
    blocks = spark.createDataFrame([("a", 1), ("a", 2), ("a", 3), ("b", 4), ("b", 5), ("c", 6)], "key string, rec long")
    assert {tuple(r) for r in within(blocks, None).select("key", "rec", "size").collect()} == {("a", 1, 3), ("a", 2, 3), ("a", 3, 3), ("b", 4, 2), ("b", 5, 2)}


def test_blocks_played_in_a_task_give_the_rows_of_distributed_rounds(spark, small, monkeypatch):
    """Small blocks write no pairs; large ones go through joins, whatever their mixture the log is the same."""
    from recallfirst import workloads

    whole = entry.queries()["rounds_benefit_host"](spark, small)
    sizes = sorted(r[0] for r in T.gold(spark, small, "host").groupBy((F.crc32(F.col("entity").cast("binary")) % 7).alias("key")).count().select("count").collect())
    made, keep = [], workloads.keep_table
    monkeypatch.setattr(workloads, "keep_table", lambda df, label: made.append(label) or keep(df, label))
    monkeypatch.setattr(workloads, "block_rounds", lambda *x, f=workloads.block_rounds: f(*x, most=sizes[len(sizes) // 2]))
    mixed = entry.queries()["rounds_benefit_host"](spark, small)
    assert made == ["host-pairs"] and mixed.schema == whole.schema
    assert sorted(tuple(r) for r in whole.collect()) == sorted(tuple(r) for r in mixed.collect())
    made.clear()
    monkeypatch.undo()
    monkeypatch.setattr(workloads, "keep_table", lambda df, label: made.append(label) or keep(df, label))
    entry.queries()["rounds_benefit_host"](spark, small)
    assert not made


def test_progressive_blocks_compare_every_pair_once(spark, small):
    n = T.load(spark, small, "part").count()
    out = entry.queries()["progressive_blocks_names"](spark, small).agg(F.sum("n").alias("n"), F.sum("yes").alias("yes")).first()
    matches = T.load(spark, small, "part").groupBy("p_name").count().agg(F.sum(F.expr("count * (count - 1) div 2"))).first()[0]
    assert (out["n"], out["yes"]) == (n * (n - 1) // 2, matches)


def test_counts_reach_full_resolution(spark, small):
    """No question cap: with ideal probabilities the questions asked in all are those that full resolution needs, in every run."""
    shape = {r["run"]: r for r in metrics.profile(T.profile_gold(spark, small, "skew"), "run").collect()}
    got = entry.queries()["score_likelihood_skew"](spark, small).collect()
    assert {r["run"]: (r["t_recall"], r["t_resolve"], r["positives"]) for r in got} == {k: (r["t_recall"], r["t_resolve"], r["t_recall"]) for k, r in shape.items()}


def test_published_shapes(spark, small):
    """Fixed values of the published record sets; every order belongs to a copy."""
    first = lambda d, n: metrics.profile(T.profile_gold(spark, d, n), "run").filter("run = 1").first()
    got = {n: first(small, n) for n in ("skew", "equal")}
    assert (got["skew"]["n"], got["skew"]["k"], got["skew"]["matches"], got["skew"]["t_recall"]) == (900, 93, 8175, 807)
    assert (got["equal"]["n"], got["equal"]["k"], got["equal"]["matches"], got["equal"]["t_recall"]) == (900, 30, 13050, 870)
    big = {n: first("/root/testdata/sf0.01", n) for n in ("sparse", "dense")}
    assert (big["sparse"]["n"], big["sparse"]["k"], big["sparse"]["k_non_single"], big["sparse"]["matches"]) == (2173, 1092, 1076, 1086)
    assert (big["dense"]["n"], big["dense"]["k"], big["dense"]["largest"], big["dense"]["matches"]) == (1878, 191, 236, 62891)
    assert T.profile_gold(spark, small, "skew").count() == T.load(spark, small, "orders").count()


def test_hybrid_with_the_widest_window_is_optimal_on_ideal_probabilities(spark, small):
    assert {r["benefit_ppm"] for r in entry.entry(spark).collect()} == {1_000_000}


@pytest.mark.parametrize("name", ["score_hybrid_n_equal", "score_size_skew", "alr_edge_1_skew", "profile_sparse", "infer_status_user", "contract_step"])
def test_results_write(spark, small, tmp_path, name):
    """Results go to Parquet, where column names that differ by case alone clash."""
    entry.queries()[name](spark, small).write.parquet(f"{tmp_path}/{name}")


def test_budget_and_pairs_once(spark):
    blocks = spark.createDataFrame([(k, r) for k in range(6) for r in range(k + 2)], "key int, rec long")
    kept = blocking.within_budget(blocks, 10)
    assert {r["size"] for r in kept.collect()} == {2, 3, 4}
    pairs = blocking.block_pairs(kept)
    assert pairs.count() == pairs.select("u", "v").distinct().count() == 6


def test_boundary_blocks_are_taken_by_key_until_the_budget_is_used_up(spark):
    blocks = spark.createDataFrame([(k, r) for k in "edcba" for r in range(3)] + [("z", 0), ("z", 1), ("y", 0)], "key string, rec long")
    assert {r["key"] for r in blocking.within_budget(blocks, 9).collect()} == {"z", "a", "b"}
    assert {r["key"] for r in blocking.within_budget(blocks, 9, fill=False).collect()} == {"z"}


def test_polylog_budget_grows_with_the_table(spark):
    """At 20,000 parts, a budget of 60,000 pairs loses matches that n log^2 n keeps."""
    loss = entry.queries()["blocking_loss_parts_polylog"](spark, "/root/testdata/sf0.1").first()
    assert loss["inside"] == loss["matches"] > 50 * entry.queries()["blocking_loss_parts"](spark, "/root/testdata/sf0.1").first()["inside"]
    test_queries_equal_their_sql(spark, "/root/testdata/sf0.1", "block_budget_parts_polylog")


POLYLOG = [n for n in entry.oracle_sql() if n.endswith("_parts_polylog")]


@pytest.mark.parametrize("name", POLYLOG)
def test_polylog_queries_equal_their_sql(spark, name):
    test_queries_equal_their_sql(spark, "/root/testdata/sf0.01", name)


def test_plans_have_no_cross_join_or_single_partition_window(spark, small):
    plan = inference.contract(T.places(spark), inference.clusters_at(spark.createDataFrame([(1, 0, 2, True)], "step int, u long, v long, label boolean"), spark.range(6).select(F.col("id").alias("rec"))))._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


CHECKED = [n for n in entry.oracle_sql() if not n.startswith(("op", "pipeline")) or n.startswith("ops_")]
CHECKED = [n for n in CHECKED if not n.endswith(("sparse", "dense"))][::4]


@pytest.mark.parametrize("name", CHECKED)
def test_queries_equal_their_sql(spark, small, name):
    con = duckdb.connect()
    for t in T.TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    want = con.sql(entry.oracle_sql()[name])
    got = entry.queries()[name](spark, small)
    assert sorted(got.columns) == sorted(want.columns)
    order = [want.columns.index(c) for c in sorted(want.columns)]
    key = lambda r: tuple((x is None, x if not isinstance(x, list) else tuple(x)) for x in r)
    assert sorted((tuple(r[i] for i in order) for r in want.fetchall()), key=key) == sorted((tuple(r[c] for c in sorted(got.columns)) for r in got.collect()), key=key)


def test_measured_runs_equal_the_measures_of_their_logs(spark):
    """Runs played and measured in one kernel against pairs by column expressions, logs and their measures; a last run of one record."""
    from recallfirst.functions import columns
    from recallfirst.kernels import replays
    from recallfirst.plans.strategies import measure_runs

    rows = [(r, 100 * r + i, 50 * r + i * i % 7) for r, n in ((1, 40), (2, 23), (3, 1)) for i in range(n)]
    gold = spark.createDataFrame(rows, "run int, rec long, entity long")
    a, b = gold.toDF("run", "u", "entity_u"), gold.toDF("run", "v", "entity_v")
    pairs = a.join(b, "run").filter("u < v").withColumn("ppm", F.expr(columns.noise_sql("mild", "entity_u = entity_v", "u", "v", 0, 40)).cast("long"))
    ppm, of = replays.noise("mild", 40), "run int, t_recall long, t_resolve long, positives long, benefit_ppm long, benefit_plus_ppm long, switch long, node_questions long"
    plain = lambda df: sorted(tuple(r) for r in df.collect())
    play = lambda s, p: run_log(pairs, s, single=True, **p).withColumn("step", F.col("local_step"))
    for s, p in (("likelihood_first", {}), ("hybrid", {"window": "n"})):
        log = play(s, p).cache()
        curve = metrics.recall_curve(log)
        plus = metrics.score(metrics.positive_curve(curve), gold).withColumnRenamed("benefit_ppm", "plus")
        want = metrics.question_counts(curve, metrics.profile(gold, "run")).join(metrics.score(curve, gold), "run").join(plus, "run").join(metrics.phase_switch(log), "run")
        assert plain(measure_runs(gold, lambda i, e, r: replays.scored(i, e, ppm, r, s, p), of)) == plain(want) != []
    p = {"window": "n"}
    want = metrics.average_loss(play("batched", {"inner": "benefit_edge", **p}), play("benefit_edge", p), metrics.profile(gold, "run"))
    got = measure_runs(gold, lambda i, e, r: replays.loss(i, e, ppm, r, "benefit_edge", p), "run int, alr double, rounds long")
    for x, y in zip(plain(got), plain(want), strict=True):
        assert x[0] == y[0] and x[2] == y[2] and abs(x[1] - y[1]) < 1e-9


@pytest.mark.parametrize("kind", ["ideal", "unif", "band", "mild"])
def test_noise_of_arrays_equals_the_expression(spark, kind):
    from recallfirst.functions import columns
    from recallfirst.kernels import replays

    rows = spark.range(4000).select((F.col("id") * 7919).alias("u"), (F.col("id") * 104729 + 5).alias("v"), (F.col("id") % 3 == 0).alias("m"))
    pdf = rows.withColumn("ppm", F.expr(columns.noise_sql(kind, "m", "u", "v", 0, 907)).cast("long")).toPandas()
    assert replays.noise(kind, 907)(pdf["m"].to_numpy(), pdf["u"].to_numpy(), pdf["v"].to_numpy()).tolist() == pdf["ppm"].tolist()
