"""Shards by balanced label propagation: linked documents drift to their neighbours' shards under quotas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise, ranked, table

SHARDS = 40
ROUNDS = 8
#: While labels move a shard may hold this share of its quota; the last step evens counts exactly.
SLACK = 1.05
#: Rows of a hub that meet in one task when votes are handed back, and cells over which links are dealt to be counted.
PART, CELLS = 256, 1024


def quotas(flow: dict[tuple[int, int], int], load: list[int], cap: float, sweeps: int = 30) -> list[float]:
    """Share of the moves into each shard that may go ahead so that no load ends above `cap`."""
    shards = range(len(load))
    share = [1.0] * len(load)
    for _ in range(sweeps):
        out = [sum(n * share[j] for (i, j), n in flow.items() if i == s) for s in shards]
        into = [sum(n for (_, j), n in flow.items() if j == s) for s in shards]
        share = [1.0 if not into[s] else min(1.0, max(0.0, (cap - load[s] + out[s]) / into[s])) for s in shards]
    return share


def homes(large: list[tuple[int, int]], shards: int, cap: int) -> tuple[list[tuple[int, int, int]], list[float]]:
    """(hub, size) of large hubs -> (hub, part, shard) and the shards' rows. A hub above a shard is cut into whole shards
    and a rest; parts go, largest first, where they fit most tightly, or else where most room is."""
    parts = [(min(cap, n - at), hub, k) for hub, n in large for k, at in enumerate(range(0, n, cap))]
    held, out = [0.0] * shards, []
    for n, hub, k in sorted(parts, key=lambda p: (-p[0], p[1:])):
        fits = [s for s in range(shards) if held[s] + n <= cap]
        at = max(fits, key=lambda s: (held[s], -s)) if fits else min(range(shards), key=lambda s: (held[s], s))
        held[at] += n
        out.append((hub, k, at))
    return out, held


def propagate(nodes: DataFrame, links: DataFrame, shards: int = SHARDS, rounds: int = ROUNDS, count: int | None = None) -> DataFrame:
    """`nodes(rid)` and `links(rid, hub)` (a node is linked with all others of its hubs) -> (rid, shard, linked).

    A hub stands for its links, so no pairs are made. A hub larger than a quarter of a shard (at most 4 * shards
    where a node has one hub: they are few enough to collect) would not get through the quotas whole: it starts
    in a shard of its own choice, whole if it fits one, and the other rows start where room is left.
    Each round: count labels in every hub part, let the part ask for its most frequent label (ties by
    a hash), let a node follow its strongest hub, and admit moves by the quota of the target. Quotas
    count linked rows alone: the others make room when counts are evened.
    No task holds a hub: labels are counted before they move, and a hub's wish goes out once for each PART of its rows.
    Null hubs link nothing; no rows give no rows.
    """
    count = nodes.count() if count is None else count
    spark = nodes.sparkSession
    cap = max(1.0, count / shards)
    whole = max(1, count // shards)
    links = links.where("hub IS NOT NULL").withColumn("cell", F.pmod(F.xxhash64("rid", F.lit(13)), F.lit(CELLS)))
    cells = links.groupBy("hub", "cell").agg(F.count(F.lit(1)).alias("c"))
    sizes = cells.groupBy("hub").agg(F.sum("c").alias("n")).where("n > 1")
    large = [(r["hub"], r["n"]) for r in sizes.where(F.col("n") > cap / 4).collect()]
    chosen, held = homes(large, shards, whole)
    room = [max(0.0, cap - h) for h in held]
    room = room if sum(room) > 0 else [1.0] * shards
    draw = F.pmod(F.xxhash64("rid", F.lit(3)), F.lit(1 << 20)) / float(1 << 20)
    start = F.lit(max(s for s in range(shards) if room[s] > 0))
    for s in reversed([s for s in range(shards) if room[s] > 0]):
        start = F.when(draw < sum(room[: s + 1]) / sum(room), F.lit(s)).otherwise(start)
    large_at = spark.createDataFrame([(h, k, s, n) for (h, k, s) in chosen for n in [dict(large)[h]]], "_hub long, _part int, _home int, _n long")
    shared = links.join(cells.select("hub", "cell").join(sizes, "hub"), ["hub", "cell"])
    own = F.broadcast(large_at.select("_hub", F.col("_n")).distinct())
    shared = shared.join(own, F.col("hub") == F.col("_hub"), "left").drop("_hub")
    part = F.floor(F.pmod(F.xxhash64("rid", F.lit(5)), F.col("_n")) / F.lit(whole)).cast("int")
    shared = shared.select("rid", "hub", F.least("n", F.lit(whole)).alias("size"), part.alias("part"))
    shared = shared.join(F.broadcast(large_at), (F.col("hub") == F.col("_hub")) & (F.col("part") == F.col("_part")), "left")
    shared = shared.select("rid", F.xxhash64("hub", F.coalesce("part", F.lit(0))).alias("hub"), "size", F.col("_home").alias("home"), start.alias("start"))
    home = shared.where("home IS NOT NULL").groupBy("rid").agg(F.min("home").alias("home"))  # a node of several large hubs has one label
    if large:
        shared = shared.drop("home").join(home, "rid", "left")
    state = materialise(shared.select("rid", "hub", "size", F.coalesce("home", "start").alias("shard")).distinct(), "labels")
    plain = nodes.select("rid", start.alias("start"))
    for k in range(rounds):
        votes = state.groupBy("hub", "shard").agg(F.count(F.lit(1)).alias("n"), F.max("size").alias("size"))
        tie = F.xxhash64("hub", "shard")
        asked = votes.groupBy("hub").agg(F.max(F.struct("n", tie.alias("tie"), "shard")).alias("top"), F.max("size").alias("size"))
        parts = F.ceil(F.col("size") / PART)
        asked = asked.select("hub", F.col("top.shard").alias("want"), F.col("top.n").alias("weight"), F.explode(F.sequence(F.lit(0).cast("long"), parts - 1)).alias("deal"))
        dealt = state.withColumn("deal", F.pmod(F.xxhash64("rid", F.lit(21)), parts))
        wish = dealt.join(asked, ["hub", "deal"]).groupBy("rid").agg(F.max(F.struct("weight", "hub", "want")).alias("best"), F.min("shard").alias("was"))
        wish = materialise(wish.select(F.col("rid").alias("node"), "was", F.col("best.want").alias("want"), F.col("best.hub").alias("lead")), "wishes")
        flow = {(r["was"], r["want"]): r["count"] for r in wish.groupBy("was", "want").count().collect()}  # at most shards squared
        load = [sum(n for (i, _), n in flow.items() if i == s) for s in range(shards)]
        flow = {k: n for k, n in flow.items() if k[0] != k[1]}
        if not flow:
            break
        share = quotas(flow, load, cap * SLACK)
        admit = F.element_at(F.array(*[F.lit(float(x)) for x in share]), F.col("want") + 1)
        draw = F.pmod(F.xxhash64("lead", F.lit(1000 + k)), F.lit(1 << 20)) / float(1 << 20)
        moved = wish.select("node", F.when(draw < admit, F.col("want")).otherwise(F.col("was")).alias("now"))
        state = materialise(state.join(moved, F.col("rid") == F.col("node")).select("rid", "hub", "size", F.col("now").alias("shard")), "labels")
    label = state.groupBy("rid").agg(F.min("shard").alias("shard"))
    out = plain.join(label, "rid", "left")
    return out.select("rid", F.coalesce("shard", "start").alias("shard"), F.col("shard").isNotNull().alias("linked"))


def even_rows(placed: DataFrame, shards: int, count: int) -> DataFrame:
    """Moves the fewest rows so that shard counts are at most one apart; adds gapless slots.

    Rows without links leave first. Arithmetic on ranks decides everything: rows above a shard's
    quota form one global sequence that fills the others' gaps in order.
    """
    held = [0] * shards
    for r in placed.groupBy("shard").count().collect():
        held[r["shard"]] = r["count"]
    big = sorted(range(shards), key=lambda s: (-held[s], s))[: count % shards]
    quota = [count // shards + (s in big) for s in range(shards)]
    over = gap = 0
    over_from, gaps = [], []
    for s in range(shards):
        over_from.append(over)
        over += max(0, held[s] - quota[s])
        if held[s] < quota[s]:
            gaps.append((gap, s, held[s]))
            gap += quota[s] - held[s]
    known = ranked(placed, "shard", "rid", count, "rank", first=F.when(F.col("linked"), 0).otherwise(1))
    at = lambda xs: F.element_at(F.array(*[F.lit(int(x)).cast("long") for x in xs]), F.col("shard") + 1)
    spare = F.when(F.col("rank") >= at(quota), at(over_from) + F.col("rank") - at(quota))
    known = known.withColumn("spare", spare)
    target, slot = F.lit(None).cast("int"), F.lit(None).cast("long")
    for first, s, n in gaps:  # at most one per shard; later gaps overwrite earlier ones
        inside = F.col("spare") >= first
        target = F.when(inside, F.lit(s)).otherwise(target)
        slot = F.when(inside, F.col("spare") - first + n).otherwise(slot)
    return known.select("rid", F.when(F.col("spare").isNull(), F.col("shard")).otherwise(target).cast("int").alias("shard"), F.when(F.col("spare").isNull(), F.col("rank")).otherwise(slot).alias("slot"))


def key_shards(docs: DataFrame, shards: int = SHARDS, id_col: str = "doc_id") -> DataFrame:
    """The `key` law: highest random weight of (id, shard); one more shard only takes rows into itself."""
    def owner(n: int):
        weights = [F.struct(F.xxhash64(F.col(id_col), F.lit(s)).alias("w"), F.lit(s).alias("s")) for s in range(n)]
        return F.greatest(*weights)["s"] if n > 1 else F.lit(0)

    return docs.withColumn("shard", owner(shards)).withColumn("grown_shard", owner(shards + 1))


def shard_documents(docs: DataFrame, shards: int = SHARDS, rounds: int = ROUNDS) -> DataFrame:
    """All documents into `shards` shards, counts at most one apart, equal texts kept together where quotas allow.

    -> doc_id, size, text_crc32, law, shard, slot, grown_shard, linked_group. Null and empty texts weigh 16
    and link nothing; repeated rows are separate members; null doc_ids are carried along; an empty table gives none.
    """
    slim = docs.select(
        F.col("doc_id").alias("doc_id"),
        (F.coalesce(F.octet_length("text"), F.lit(0)) + 16).cast("long").alias("size"),
        F.crc32(F.coalesce("text", F.lit("")).cast("binary")).alias("text_crc32"),
        F.when(F.length("text") > 0, F.xxhash64("text")).alias("hub"),
    )
    slim = materialise(slim.withColumn("rid", F.monotonically_increasing_id()), "sizes")
    count = slim.count()
    placed = propagate(slim.select("rid"), slim.select("rid", "hub"), shards, rounds, count)
    final = even_rows(materialise(placed, "placed"), shards, count)
    out = slim.join(final, "rid")
    return out.select(
        "doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", F.col("slot").cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"), F.col("hub").alias("linked_group"),
    )


def op1_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard_documents(table(spark, sf_dir, "documents"))


def cut_share(result: DataFrame) -> float:
    """Share of linked rows that lie outside the shard holding most of their group (capped at a shard)."""
    groups = result.where("linked_group IS NOT NULL").groupBy("linked_group", "shard").agg(F.count(F.lit(1)).alias("n"))
    per = groups.groupBy("linked_group").agg(F.sum("n").alias("all"), F.max("n").alias("most")).where("all > 1")
    r = per.agg(F.sum("all").alias("a"), F.sum("most").alias("m")).first()
    return 0.0 if not r["a"] else 1 - r["m"] / r["a"]


__all__ = ["SHARDS", "cut_share", "even_rows", "key_shards", "op1_sharding", "propagate", "quotas", "shard_documents"]
