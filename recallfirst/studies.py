"""Registered studies: state operators over real tables, bad cases of the analysis laid over all orders, and matching of whole documents
from silver labels to question curves.

Like ``workloads``: every entry has its SQL where SQL can say it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recallfirst.kernels import replays
from recallfirst.operators import blocking, calibration, inference, metrics, progressive
from recallfirst.plans.rounds import batched_rounds
from recallfirst.plans.scratch import keep_table
from recallfirst.plans.strategies import ordered_log, rows_of_runs, run_log
from recallfirst.sources import tables as T

from .workloads import CONTRACT_SQL, NEAR_SQL, PROBE_SQL, REGISTRY, USER_STATE_SQL, _user_state, names, probe_pairs, query, user_answers

# --- state operators -------------------------------------------------------------------------------------------------------------

PROBE_STATE_SQL = f"WITH {USER_STATE_SQL}, {PROBE_SQL}"
WALLS_SQL = "w AS (SELECT DISTINCT least(x.cluster, y.cluster) AS cu, greatest(x.cluster, y.cluster) AS cv FROM a JOIN st x ON x.rec = a.u JOIN st y ON y.rec = a.v WHERE NOT a.label)"
BOTH_SQL = "b AS (SELECT u AS rec, v AS other, ppm FROM q UNION ALL SELECT v, u, ppm FROM q)"
STATUS_SQL = "z AS (SELECT q.u, q.v, CASE WHEN x.cluster = y.cluster THEN 'YES' WHEN w.cu IS NOT NULL THEN 'NO' ELSE 'OPEN' END AS status FROM q JOIN st x ON x.rec = q.u JOIN st y ON y.rec = q.v LEFT JOIN w ON w.cu = least(x.cluster, y.cluster) AND w.cv = greatest(x.cluster, y.cluster))"


def _processed(spark, sf_dir) -> DataFrame:
    return T.load(spark, sf_dir, "events").select(F.col("event_id").alias("rec")).filter("rec % 3 = 0")


@query("log_answers_user", f"{PROBE_STATE_SQL} SELECT q.u, q.v, a.label FROM q LEFT JOIN a ON a.u = q.u AND a.v = q.v")
def log_answers_user(spark, sf_dir):
    """Answers of a stored log, null where it has none."""
    return inference.from_log(probe_pairs(spark, sf_dir).select("u", "v"), user_answers(spark, sf_dir))


@query("counted_user", f"WITH {USER_STATE_SQL} SELECT row_number() OVER (ORDER BY u) AS question, u, v, label FROM a")
def counted_user(spark, sf_dir):
    """Every question asked again the other way round later: each counts once."""
    first = user_answers(spark, sf_dir).select("u", "v", "label", "step")
    again = first.select(F.col("v").alias("u"), F.col("u").alias("v"), "label", (F.col("step") + (1 << 40)).alias("step"))
    return inference.counted(first.unionByName(again))


@query("delete_step_user", f"{CONTRACT_SQL}, {WALLS_SQL} SELECT f.* FROM f ANTI JOIN w ON f.cu = w.cu AND f.cv = w.cv")
def delete_step_user(spark, sf_dir):
    answers, state = _user_state(spark, sf_dir)
    return inference.delete(inference.contract(probe_pairs(spark, sf_dir), state), inference.barriers(answers, state))


for _by, _column in (("p", "ppm_max"), ("gain", "gain")):
    query(
        f"node_questions_{_by}",
        f"{PROBE_STATE_SQL}, {BOTH_SQL}, n AS (SELECT b.rec, st.cluster, st.size, max(ppm) AS ppm_max, CAST(sum(ppm) AS BIGINT) AS gain FROM b JOIN st ON st.rec = b.other WHERE b.rec % 3 <> 0 AND b.other % 3 = 0 GROUP BY ALL) SELECT *, row_number() OVER (PARTITION BY rec ORDER BY {_column} DESC, cluster) AS rank FROM n",
    )(lambda s, d, by=_by: inference.node_questions(probe_pairs(s, d), _user_state(s, d)[1], _processed(s, d), by).withColumn("rank", F.col("rank").cast("long")))

MEMBER_SQL = "m AS (SELECT b.rec, y.cluster, y.size, CAST(sum(ppm) AS BIGINT) AS gain_ppm FROM b JOIN st x ON x.rec = b.rec JOIN st y ON y.rec = b.other WHERE x.cluster <> y.cluster GROUP BY ALL)"
query("membership_user", f"{PROBE_STATE_SQL}, {BOTH_SQL}, {MEMBER_SQL} SELECT *, gain_ppm // size AS mean_ppm FROM m")(lambda s, d: inference.membership(probe_pairs(s, d), _user_state(s, d)[1]))
query("node_benefit_user", f"{PROBE_STATE_SQL}, {BOTH_SQL}, {MEMBER_SQL} SELECT rec, max(gain_ppm) AS benefit_ppm FROM m WHERE rec % 3 <> 0 AND cluster IN (SELECT cluster FROM st WHERE rec % 3 = 0) GROUP BY rec")(
    lambda s, d: inference.node_benefit(probe_pairs(s, d), _user_state(s, d)[1], _processed(s, d))
)


@query("resolved_user", f"{PROBE_STATE_SQL}, {WALLS_SQL}, {STATUS_SQL} SELECT count(*) FILTER (WHERE status = 'OPEN') AS n_open, count(*) FILTER (WHERE status = 'OPEN') = 0 AS resolved FROM z")
def resolved_user(spark, sf_dir):
    return inference.is_resolved(probe_pairs(spark, sf_dir), *_user_state(spark, sf_dir))


@query("finalise_user", f"{PROBE_STATE_SQL}, {WALLS_SQL}, {STATUS_SQL} SELECT u, v, status = 'YES' AS label, status <> 'OPEN' AS inferred FROM z")
def finalise_user(spark, sf_dir):
    return inference.finalise(probe_pairs(spark, sf_dir), *_user_state(spark, sf_dir))


query("records_subset_probe", f"WITH {PROBE_SQL} SELECT u, v, ppm FROM q WHERE u % 3 = 0 AND v % 3 = 0")(lambda s, d: inference.records_subset(probe_pairs(s, d), _processed(s, d)).select("u", "v", "ppm"))
query("sides_differ_probe", f"WITH {PROBE_SQL} SELECT u, v, ppm FROM q JOIN events x ON x.event_id = u JOIN events y ON y.event_id = v WHERE x.event_type <> y.event_type")(
    lambda s, d: blocking.sides_differ(probe_pairs(s, d), T.load(s, d, "events").select(F.col("event_id").alias("rec"), F.col("event_type").alias("side")))
)
query("all_pairs_nation", "SELECT CAST(a.n_nationkey AS BIGINT) AS u, CAST(b.n_nationkey AS BIGINT) AS v FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey")(
    lambda s, d: blocking.all_pairs(T.load(s, d, "nation").select(F.col("n_nationkey").cast("long").alias("rec")))
)


@query(
    "bcubed_user",
    f"WITH {USER_STATE_SQL}, c AS (SELECT user_id % 40 AS entity, cluster, count(*) AS c FROM st JOIN events ON event_id = st.rec GROUP BY ALL), e AS (SELECT c, sum(c) OVER (PARTITION BY cluster) AS made, sum(c) OVER (PARTITION BY entity) AS truth FROM c) SELECT CAST(sum(c) AS BIGINT) AS n, CAST(sum(c * (c * 1000000 // made)) // sum(c) AS BIGINT) AS precision_ppm, CAST(sum(c * (c * 1000000 // truth)) // sum(c) AS BIGINT) AS recall_ppm FROM e",
)
def bcubed_user(spark, sf_dir):
    gold = T.load(spark, sf_dir, "events").select(F.col("event_id").alias("rec"), (F.col("user_id") % 40).alias("entity"))
    return metrics.bcubed_at(_user_state(spark, sf_dir)[1], gold)


@query(
    "rounds_seeded_conv",
    "WITH g AS (SELECT conv_id, count(*) AS c FROM conversations GROUP BY 1), s AS (SELECT count(*) AS c FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1 WHERE a.turn % 2 = 0) SELECT (SELECT CAST(sum(c - 1) AS BIGINT) FROM g) - s.c AS positives, (SELECT CAST(sum(c * (c - 1) // 2) AS BIGINT) FROM g) - s.c AS found FROM s",
)
def rounds_seeded_conv(spark, sf_dir):
    """Rounds that go on from known answers: neighbouring turns, each even one with the next, are known to match; the rest is asked, and
    nothing twice. Blocks are pairs of conversations."""
    turns = T.load(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("rec"), F.col("conv_id").alias("entity"), "turn")
    gold = turns.select("rec", "entity")
    blocks = turns.select(F.expr("entity div 2").alias("key"), F.lit(1).alias("size"), "rec")
    pairs = blocking.block_pairs(blocks).select("u", "v").withColumn("ppm", F.when(F.expr("u div 1000 = v div 1000"), 700_000).otherwise(100_000).cast("long"))
    known = turns.filter("turn % 2 = 0").select(F.col("rec").alias("u"), (F.col("rec") + 1).alias("v"))
    known = known.join(gold.select(F.col("rec").alias("v")), "v", "left_semi").withColumn("label", F.lit(True))
    log = batched_rounds(keep_table(pairs, "conv-pairs"), keep_table(gold, "conv-gold"), seed_answers=keep_table(known.select("u", "v", "label"), "conv-known"))
    return log.agg(F.count_if("label").alias("positives"), F.sum("gain").cast("long").alias("found"))


# --- sorted neighbourhood with an answerer ---------------------------------------------------------------------------------------------

LOOK_SQL = f"n AS ({NEAR_SQL}), l AS (SELECT n.*, p.p_size % 4 = q.p_size % 4 AS label FROM n JOIN part p ON p.p_partkey = u JOIN part q ON q.p_partkey = v)"


@query("look_ahead_parts", f'WITH {LOOK_SQL} SELECT coalesce(max(CASE WHEN NOT label THEN dist END) OVER (PARTITION BY "at" ORDER BY dist ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) + 1 AS round, dist, "at", u, v, label FROM l')
def look_ahead_parts(spark, sf_dir):
    """Parts in the order of their names; matching means equal sizes modulo four, so that yes and no mix."""
    gold = T.load(spark, sf_dir, "part").select(F.col("p_partkey").alias("rec"), (F.col("p_size") % 4).alias("entity"))
    pairs = inference.from_gold(progressive.sorted_neighbourhood(names(spark, sf_dir), "key", 5), gold)
    return progressive.look_ahead(pairs.select("dist", "at", "u", "v", "label"))


@query("neighbourhood_curve_names", "WITH g AS (SELECT count(*) AS c FROM part GROUP BY p_name) SELECT CAST(sum(c - 1) AS BIGINT) AS positives, CAST(sum(c * (c - 1) // 2) AS BIGINT) AS found FROM g")
def neighbourhood_curve_names(spark, sf_dir):
    """The sorted neighbourhood with look-ahead asked in its order, what follows from answers left out; yes-answers and pairs found."""
    gold = T.load(spark, sf_dir, "part").select(F.col("p_partkey").alias("rec"), F.crc32(F.col("p_name").cast("binary")).alias("entity"))
    pairs = inference.from_gold(progressive.sorted_neighbourhood(names(spark, sf_dir), "key", 5), gold)
    order = progressive.look_ahead(pairs.select("dist", "at", "u", "v", "label"))
    rows = progressive.in_given_order(order, F.col("round"), F.col("at"), F.col("dist"))
    log = run_log(keep_table(inference.from_gold(rows.select("u", "v", "ppm"), gold), "near-pairs"), "likelihood_first", ask="best_pair")
    return log.agg(F.count_if("label").alias("positives"), F.sum("gain").cast("long").alias("found"))


# --- analysis: bad and good cases over all orders ------------------------------------------------------------------------------------------

COPY = 900


def _copies(spark, sf_dir, entity: str) -> DataFrame:
    """(rec, run, at, entity) of every order; ``entity`` is an expression of ``at``, a record's place in its copy of 900."""
    rows = T.load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("rec"), F.expr(f"cast(o_orderkey div {COPY} + 1 as int)").alias("run"), F.expr(f"o_orderkey % {COPY}").alias("at"))
    return rows.withColumn("entity", F.expr(f"cast(run * {COPY} as long) + {entity}"))


def _inside(rows: DataFrame, ppm: str) -> DataFrame:
    """Pairs inside entities, with probabilities by an expression of the places x < y."""
    a, b = rows.select("run", "entity", F.col("rec").alias("u"), F.col("at").alias("x")), rows.select("entity", F.col("rec").alias("v"), F.col("at").alias("y"))
    pairs = a.join(b, "entity").filter("u < v").withColumn("ppm", F.expr(ppm).cast("long"))
    return pairs.select("u", "v", "ppm", F.col("entity").alias("entity_u"), F.col("entity").alias("entity_v"), "run")


CASE_SQL = f"g AS (SELECT o_orderkey // {COPY} + 1 AS run, {{entity}} AS entity, count(*) AS c FROM (SELECT *, o_orderkey % {COPY} AS spot FROM orders) GROUP BY ALL)"
THIRDS = "CASE WHEN {at} < 300 THEN 0 ELSE 1 + ({at} - 300) {div} 2 END"


@query(
    "bad_case_likelihood",
    f"WITH {CASE_SQL.format(entity=THIRDS.format(div='//', at='spot'))}, r AS (SELECT run, count(*) FILTER (WHERE entity > 0 AND c = 2) AS m, max(c) AS l FROM g GROUP BY run), i AS (SELECT *, CASE WHEN m <= l - 1 THEN m * (m + 1) // 2 ELSE l * (l - 1) // 2 + m - (l - 1) END AS best FROM r WHERE m > 0) SELECT CAST(run AS INT) AS run, m AS t, m AS found, best, best * 1000000 // m AS factor_ppm FROM i",
)
def bad_case_likelihood(spark, sf_dir):
    """A third of each copy is one entity, the rest are pairs of higher probability: the likelihood order finds one matching pair per
    yes-answer where the ideal one finds a number that grows with them."""
    gold = keep_table(_copies(spark, sf_dir, THIRDS.format(div="div", at="at")), "thirds")
    log = run_log(_inside(gold, "case when x >= 300 then 900000 else 500000 end"), "likelihood_first", single=True)
    curve = metrics.recall_curve(log, "local_step")
    pairs = gold.filter("at >= 300").groupBy("run", "entity").count().filter("count = 2").groupBy("run").agg(F.count("*").alias("t"))
    best = metrics.ideal_curve(gold, "run").withColumnRenamed("found", "best")
    rows = metrics.positive_curve(curve).join(F.broadcast(pairs), ["run", "t"]).join(best, ["run", "t"])  # one row a run
    return rows.select("run", "t", "found", F.col("best").cast("long").alias("best"), F.floor(F.col("best") * 1_000_000 / F.col("found")).cast("long").alias("factor_ppm"))


@query(
    "bad_case_size_order",
    f"WITH {CASE_SQL.format(entity='spot % 30')}, r AS (SELECT run, count(*) AS k, max(c) AS s FROM g GROUP BY run), t AS (SELECT *, unnest(range(1, k * (s - 1) + 1)) AS t FROM r) SELECT CAST(run AS INT) AS run, t, k * ((t // k) * (t // k + 1) // 2) + (t % k) * (t // k + 1) AS found, (t // (s - 1)) * (s * (s - 1) // 2) + (t % (s - 1)) * (t % (s - 1) + 1) // 2 AS best FROM t",
)
def bad_case_size_order(spark, sf_dir):
    """Thirty entities of one size whose records have falling expected sizes: size order grows all of them side by side."""
    gold = keep_table(_copies(spark, sf_dir, "at % 30"), "even")
    curve = rows_of_runs(gold, replays.grown_evenly, "run int, t long, found long")
    best = metrics.ideal_curve(gold, "run").withColumnRenamed("found", "best")
    # the planner does not see how many rows the ideal curve unfolds to and would broadcast it
    return curve.join(best.hint("merge"), ["run", "t"]).select("run", "t", "found", F.col("best").cast("long").alias("best"))


# --- documents: silver labels, token blocks, calibration, the large comparison ---------------------------------------------------------------

WORDS_SQL = "wd AS MATERIALIZED (SELECT doc_id AS rec, list_filter(string_split_regex(lower(coalesce(text, '')), '[^a-z0-9]+'), lambda x: x <> '') AS w FROM documents)"
SILVER_SQL = f"""WITH RECURSIVE {WORDS_SQL}, s AS MATERIALIZED (SELECT rec, list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')] ELSE list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2]) END) AS f FROM wd),
x AS MATERIALIZED (SELECT rec, len(f) AS n, unnest(f) AS m FROM s), l AS MATERIALIZED (SELECT a.rec AS u, b.rec AS v FROM x a JOIN x b ON a.m = b.m AND a.rec <> b.rec GROUP BY a.rec, b.rec, a.n, b.n HAVING count(*) * 3 >= a.n + b.n),
r AS (SELECT rec AS a, rec AS b FROM wd UNION SELECT r.a, l.v FROM r JOIN l ON r.b = l.u), sv AS MATERIALIZED (SELECT a AS rec, min(b) AS entity FROM r GROUP BY a)"""
DOC_BLOCK_SQL = "bl AS MATERIALIZED (SELECT rec, unnest(list_distinct(w)) AS key FROM wd), z AS MATERIALIZED (SELECT key, count(*) AS size FROM bl GROUP BY key HAVING count(*) > 1), o AS (SELECT key, size, sum(size * (size - 1) // 2) OVER (ORDER BY size, key ROWS UNBOUNDED PRECEDING) AS upto FROM z), kp AS MATERIALIZED (SELECT bl.key, rec, size FROM bl JOIN o USING (key) WHERE upto <= (SELECT floor(count(*) * pow(log2(count(*)), 2)) FROM documents))"
DOC_PAIR_SQL = "pr AS MATERIALIZED (SELECT a.rec AS u, b.rec AS v FROM kp a JOIN kp b ON a.key = b.key AND a.rec < b.rec GROUP BY a.rec, b.rec), sm AS MATERIALIZED (SELECT u, v, len(list_intersect(list_distinct(x.w), list_distinct(y.w))) * 1000000 // (len(list_distinct(x.w)) + len(list_distinct(y.w)) - len(list_intersect(list_distinct(x.w), list_distinct(y.w)))) AS sim_ppm FROM pr JOIN wd x ON x.rec = u JOIN wd y ON y.rec = v)"


def _words() -> F.Column:
    return F.filter(F.split(F.lower(F.coalesce("text", F.lit(""))), "[^a-z0-9]+"), lambda x: x != "")


def doc_words(spark, sf_dir) -> DataFrame:
    """(rec, w, feats): all words of every whole text, and the distinct ones."""
    return T.load(spark, sf_dir, "documents").select(F.col("doc_id").alias("rec"), _words().alias("w")).withColumn("feats", F.array_distinct("w"))


@query("silver_docs", f"{SILVER_SQL} SELECT rec, entity FROM sv")
def silver_docs(spark, sf_dir):
    """Entities of documents: three-word shingles that agree by half."""
    n = F.size("w")
    a, b, c = (F.slice("w", i, F.greatest(n - 2, F.lit(0))) for i in (1, 2, 3))
    pair = lambda x, y: F.concat_ws(" ", x, y)
    three = F.zip_with(F.zip_with(a, b, pair), c, pair)
    sets = F.when(n == 0, F.array().cast("array<string>")).when(n < 3, F.array(F.array_join("w", " "))).otherwise(F.array_distinct(three))
    hashed = F.transform(sets, lambda x: F.xxhash64(x))
    return blocking.silver(doc_words(spark, sf_dir).select("rec", hashed.alias("feats")))


@query("blocks_docs", f"WITH {WORDS_SQL}, {DOC_BLOCK_SQL} SELECT key, rec, size FROM kp")
def blocks_docs(spark, sf_dir):
    """Token blocks of n log^2 n pairs, the boundary size filled by key."""
    rows = doc_words(spark, sf_dir)
    return blocking.within_budget(blocking.token_blocks(rows), blocking.budget_of(T.load(spark, sf_dir, "documents").count())).select("key", "rec", "size")


@query("sim_docs", f"WITH {WORDS_SQL}, {DOC_BLOCK_SQL}, {DOC_PAIR_SQL} SELECT u, v, sim_ppm FROM sm")
def sim_docs(spark, sf_dir):
    """Jaccard similarity of the distinct words of blocked pairs."""
    sets = doc_words(spark, sf_dir).select("rec", F.transform("feats", lambda x: F.xxhash64(x)).alias("feats"))
    return blocking.block_similarities(blocks_docs(spark, sf_dir), sets)


def _labelled_docs(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    gold = keep_table(silver_docs(spark, sf_dir), "doc-silver")
    return keep_table(inference.from_gold(sim_docs(spark, sf_dir), gold), "doc-sims"), gold


@query("calibrate_docs", f"{SILVER_SQL}, {DOC_BLOCK_SQL}, {DOC_PAIR_SQL}, cl AS (SELECT CAST(least(sim_ppm * 20 // 1000000, 19) AS INT) AS bucket, x.entity = y.entity AS label FROM sm JOIN sv x ON x.rec = u JOIN sv y ON y.rec = v) SELECT bucket, count(*) AS n_pairs, count(*) AS n_asked, count(*) FILTER (WHERE label) AS n_yes, count(*) FILTER (WHERE label) * 1000000 // count(*) AS ppm FROM cl GROUP BY bucket")
def calibrate_docs(spark, sf_dir):
    sims, _ = _labelled_docs(spark, sf_dir)
    return calibration.calibrate(sims, calibration.width_buckets(sims, 20))


#: The large comparison: w = log n, theta = 0, tau = log n, beside the likelihood order and the sorted neighbourhood with look-ahead.
LARGE = {"likelihood": ("likelihood_first", {}), "edge_log": ("benefit_edge", {"window": "log"}), "hybrid_log": ("hybrid", {"window": "log", "tau": "log", "theta": 0})}


def large_docs(spark, sf_dir, label: str) -> DataFrame:
    """(t, positives, found) of a strategy over blocked, calibrated pairs of documents, to full resolution."""
    sims, _ = _labelled_docs(spark, sf_dir)
    cuts = keep_table(calibration.width_buckets(sims, 20), "doc-cuts")
    pairs = calibration.apply_map(sims, cuts, calibration.calibrate(sims, cuts)).filter("ppm > 0").select("u", "v", "ppm", "entity_u", "entity_v")
    strategy, params = LARGE[label]
    log = ordered_log(run_log(keep_table(pairs, "doc-pairs"), strategy, ask="best_pair", **params))
    return metrics.recall_curve(log).select("t", "positives", "found")


for _label in LARGE:
    query(f"large_docs_{_label}")(lambda s, d, label=_label: large_docs(s, d, label))

__all__ = ["REGISTRY"]
