"""Sharding on a consistent-hash ring with virtual nodes and bounded loads.

Every shard owns ``virtual_nodes`` points of the ring; a row belongs to the arc that its key's hash falls in. Loads are
bounded by planning over arcs instead of rows: one aggregation counts the rows of each arc (shards x virtual nodes
counts, whatever the corpus), the driver walks the ring once, and rows over a full shard's bound continue clockwise to
the next shard with room, arc by arc. The plan is a list of stretches (arc, ranks, shard, first slot) of the same
bounded size; a row finds its stretch by its rank within its arc. A hot key cannot crowd a task: a row's place on the
ring hashes doc_id together with its text, and rank windows run inside (arc, sub-arc) groups of bounded share.

Laws: ``rows`` (counts at most one apart), ``bytes`` (stretches cut by bytes, so sizes end up within about one row a
sub-arc of each other), ``key`` (no bound: doc_id and the shard count alone decide, and one more shard takes rows only into itself).

Defined cases: a null text has no bytes (size 1, crc 0); rows equal in doc_id and text are interchangeable and take
neighbouring slots; null doc_ids hash like any value; extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from bisect import bisect_left

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import keep_table

RING = 1 << 31


def _mix(shard: int, node: int) -> int:
    """A fixed 31-bit point for a virtual node (splitmix-style integer mixing)."""
    x = (shard * 0x9E3779B97F4A7C15 + node * 0xD1B54A32D192ED03 + 0x2545F4914F6CDD1D) & (2**64 - 1)
    for m in (0xBF58476D1CE4E5B9, 0x94D049BB133111EB):
        x = ((x ^ (x >> 30)) * m) & (2**64 - 1)
    return (x ^ (x >> 31)) % RING


def ring(shards: int, virtual_nodes: int) -> list[tuple[int, int]]:
    """Points (place, shard) in clockwise order; adding a shard only adds points."""
    return sorted({_mix(s, v): s for s in range(shards - 1, -1, -1) for v in range(virtual_nodes)}.items())


def plan(points: list[tuple[int, int]], counts: dict[int, int], bounds: list[int]) -> list[tuple[int, int, int, int, int]]:
    """Stretches (arc, first rank, last rank, shard, first slot): each arc's rows go to its owner while that has room,
    then on clockwise. ``bounds`` must add up to at least the number of rows."""
    room, filled, out, n = list(bounds), [0] * len(bounds), [], len(points)
    following: dict[int, int] = {}

    def after(i: int) -> int:
        """Next point, from ``i`` on, whose shard has room."""
        seen = []
        while room[points[i][1]] == 0:
            seen.append(i)
            i = following.get(i, (i + 1) % n)
        for x in seen:
            following[x] = i
        return i

    for arc in range(n):
        rank, left, at = 0, counts.get(arc, 0), arc
        while left:
            at = after(at)
            shard = points[at][1]
            take = min(left, room[shard])
            out.append((arc, rank, rank + take - 1, shard, filled[shard]))
            room[shard] -= take
            filled[shard] += take
            rank, left = rank + take, left - take
    return out


def shard(docs: DataFrame, shards: int = 16, law: str = "rows", virtual_nodes: int = 64, sub_arcs: int = 16) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard (``key`` law only), one row per row of ``docs``."""
    spark = docs.sparkSession
    points = ring(shards, virtual_nodes)
    text = F.coalesce("text", F.lit(""))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.xxhash64(text).alias("tie"))
    by = F.xxhash64("doc_id") if law == "key" else F.xxhash64("doc_id", "tie")
    rows = keep_table(rows.withColumn("place", F.pmod(by, F.lit(RING)).cast("long")), "ring-rows")
    rows = rows.withColumn("arc", _search(F.col("place"), [p for p, _ in points])).withColumn("sub", F.pmod(F.xxhash64("tie", "doc_id"), F.lit(sub_arcs)).cast("int"))
    weight = F.sum("size") if law == "bytes" else F.count("*")
    groups = [(r["arc"], r["sub"], r["n"], r["w"]) for r in rows.groupBy("arc", "sub").agg(F.count("*").alias("n"), weight.alias("w")).collect()]  # at most points x sub_arcs
    total = sum(g[3] for g in groups)
    stretches, base = [], {}
    if law in ("rows", "bytes"):
        per_arc: dict[int, int] = {}
        for arc, sub, _, w in sorted(groups):
            base[arc, sub] = per_arc.get(arc, 0)
            per_arc[arc] = base[arc, sub] + w
        stretches = plan(points, per_arc, [total // shards + (s < total % shards) for s in range(shards)])
    else:
        stretches = [(i, 0, 2**62, s, 0) for i, (_, s) in enumerate(points)]
        base = {(arc, sub): 0 for arc, sub, *_ in groups}
    order = Window.partitionBy("arc", "sub").orderBy("place", "doc_id", "tie")
    if law == "bytes":
        running = F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("size")
    else:
        running = (F.row_number().over(order) - 1).cast("long")
    bases = spark.createDataFrame([(a, s, b) for (a, s), b in base.items()], "arc int, sub int, base long")
    plans = spark.createDataFrame(stretches, "p_arc int, lo long, hi long, shard int, first long")
    # both sides hold at most points x sub_arcs rows, a bound set by parameters alone
    rows = rows.withColumn("run", running).join(F.broadcast(bases), ["arc", "sub"]).withColumn("rank", F.col("run") + F.col("base"))
    rows = rows.join(F.broadcast(plans), (F.col("arc") == F.col("p_arc")) & F.col("rank").between(F.col("lo"), F.col("hi")))
    if law == "rows":
        rows = rows.withColumn("slot", F.col("first") + F.col("rank") - F.col("lo"))
    else:
        rows = _slots(rows, sub_arcs)
    grown = _owner(ring(shards + 1, virtual_nodes)) if law == "key" else F.lit(None).cast("int")
    return rows.select("doc_id", "size", "text_crc32", F.lit(law).alias("law"), "shard", F.col("slot").cast("long").alias("slot"), grown.alias("grown_shard"))


def _slots(rows: DataFrame, sub_arcs: int) -> DataFrame:
    """Gapless slots where the plan does not count rows: ranks in (shard, arc, sub) plus the groups' offsets."""
    spark = rows.sparkSession
    rows = keep_table(rows.select("doc_id", "size", "text_crc32", "tie", "place", "shard", "arc", "sub"), "ring-placed")
    found = sorted((r["shard"], r["arc"], r["sub"], r["n"]) for r in rows.groupBy("shard", "arc", "sub").agg(F.count("*").alias("n")).collect())
    offsets, filled = [], {}
    for s, a, b, n in found:
        offsets.append((s, a, b, filled.get(s, 0)))
        filled[s] = filled.get(s, 0) + n
    offsets = spark.createDataFrame(offsets, "shard int, arc int, sub int, start long")
    order = Window.partitionBy("shard", "arc", "sub").orderBy("place", "doc_id", "tie")
    return rows.withColumn("r", F.row_number().over(order) - 1).join(F.broadcast(offsets), ["shard", "arc", "sub"]).withColumn("slot", F.col("start") + F.col("r"))


def _owner(points):
    owners = F.array(*[F.lit(s) for _, s in points])
    return F.get(owners, _search(F.col("place"), [p for p, _ in points]))


def _search(place, ends: list[int]):
    """Index of the first point at or clockwise of ``place``: a binary search folded over its step widths."""
    spots = F.array(*[F.lit(p).cast("long") for p in ends])
    steps = [1 << k for k in range(len(ends).bit_length() - 1, -1, -1)]
    below = F.aggregate(F.array(*[F.lit(s) for s in steps]), F.lit(0), lambda a, s: F.when((a + s <= len(ends)) & (F.get(spots, a + s - 1) < place), a + s).otherwise(a))
    return F.pmod(below, F.lit(len(ends))).cast("int")


def owner_of(place: int, points: list[tuple[int, int]]) -> int:
    """The same search for one place, for tests."""
    return bisect_left([p for p, _ in points], place) % len(points)


def op6_sharding(spark, sf_dir):
    from .common import documents

    return shard(documents(spark, sf_dir))
