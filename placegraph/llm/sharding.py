"""Balanced label propagation: copies of a text move to one shard under quotas.

Every row starts with the label (shard) that a hash gives it. Equal texts are linked to each
other, so the labels of a group are votes of neighbours: in a round each group that is not
at rest moves to the shard where most of its members are, among the shards that still have
room for groups of its size. Where more groups want a shard than its quota holds, the first
by rank move and the others look for their next best shard in the next round; rounds end
when every group is at rest. Larger groups reserve room before smaller ones, so a group is cut
only if no shard can hold it, and then into as few pieces as the room allows. Rows without a
copy have no neighbour: they are dealt last, so that shard counts differ by at most one (law
``rows``).

Only DataFrame operations are used; the driver sees the number of groups by size and
preferred shard: there are at most as many sizes as the square root of twice the rows. Null
texts count as empty. Repeated rows are separate rows.
"""

from __future__ import annotations

from itertools import accumulate

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from placegraph.llm.common import materialize, text_key

#: Rows aimed at in one rank bucket, and the most buckets of one key; beyond them the narrow
#: rows of a bucket grow and are sorted on disk.
BUCKET_ROWS, MOST_BUCKETS = 500, 1 << 16


def buckets(n: int) -> int:
    return max(1, min(MOST_BUCKETS, n // BUCKET_ROWS))


def ranked(df: DataFrame, by: list[str], order: list[Column], spread: Column, n: int, out: str) -> DataFrame:
    """Gapless rank from 0 within ``by``: rank within a hash bucket plus the rows of the
    buckets before it. No task sees more than a bucket or the counts of one key."""
    width = buckets(n)
    df = df.withColumn("_bucket", F.pmod(spread, F.lit(width)).cast("int"))
    counts = df.groupBy(*by, "_bucket").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*by).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(*by, "_bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    local = F.row_number().over(Window.partitionBy(*by, "_bucket").orderBy(*order))
    joined = df.withColumn("_local", local).join(offsets, [*by, "_bucket"])
    return joined.withColumn(out, (F.col("_before") + F.col("_local") - 1).cast("bigint")).drop("_bucket", "_local", "_before")


def _level(n: int, size: int, room: list[int]) -> list[int]:
    """Of n groups of a size, how many each shard takes so that rooms end as level as can be."""
    low, high = 0, max(room)
    while low < high:  # the highest level above which the shards have room for n groups
        level = (low + high + 1) // 2
        low, high = (level, high) if sum(max(0, r - level) // size for r in room) >= n else (low, level - 1)
    take = [max(0, r - low) // size for r in room]
    for s in sorted(range(len(room)), key=lambda s: room[s] - take[s] * size)[: max(0, sum(take) - n)]:
        take[s] -= take[s] > 0
    for s in sorted(range(len(room)), key=lambda s: room[s]):  # shards of which none was taken above
        take[s] -= min(take[s], max(0, sum(take) - n))
    return take


def plan(wanted: dict[int, list[int]], quota: list[int]) -> tuple[dict[int, list[int]], list[tuple[int, int, list[int]]], list[int]]:
    """Room reserved by size, from the number of groups of a size that want each shard:
    ``{members: groups by shard}``, the groups that no shard can hold as ``(members, ordinal,
    rows by shard)``, and the room left by shard. Wishes come first, the rest is levelled."""
    room, whole, pieces = list(quota), {}, []
    for size in sorted(wanted, reverse=True):
        n = sum(wanted[size])
        take = [min(w, r // size) for w, r in zip(wanted[size], room, strict=True)]
        room = [r - t * size for r, t in zip(room, take, strict=True)]
        more = _level(n - sum(take), size, room)
        room = [r - t * size for r, t in zip(room, more, strict=True)]
        whole[size] = [a + b for a, b in zip(take, more, strict=True)]
        for ordinal in range(n - sum(whole[size])):
            rows, left = [0] * len(room), size
            while left:
                s = max(range(len(room)), key=room.__getitem__)
                rows[s] += min(left, room[s])
                left, room[s] = left - min(left, room[s]), room[s] - min(left, room[s])
            pieces.append((size, ordinal, rows))
    return whole, pieces, room


def _demand(open_: DataFrame, shards: int) -> dict[int, list[int]]:
    found: dict[int, list[int]] = {}
    for r in open_.groupBy("members", "wish").count().where("wish >= 0").collect():  # sizes times shards
        found.setdefault(r["members"], [0] * shards)[r["wish"]] = r["count"]
    return found


def _wished(groups: DataFrame, free: Column) -> DataFrame:
    """``wish``: the shard with most members of the group among those that are free, or -1."""
    best = F.array_max(F.filter(F.transform("votes", lambda v, i: F.when(F.get(free, i) > 0, F.struct(v, F.xxhash64("g1", i).alias("tie"), i.alias("shard")))), lambda x: x.isNotNull()))
    return groups.withColumn("wish", F.coalesce(best["shard"].cast("int"), F.lit(-1)))


def propagate(groups: DataFrame, quota: list[int]) -> tuple[DataFrame, list[int]]:
    """Groups ``(g1, g2, members, votes)`` with the ``shard`` at which each comes to rest, or
    ``_pieces`` (running totals of rows by shard) where none can hold it; and the room left."""
    spark, shards = groups.sparkSession, len(quota)
    order, spread = [F.col("g1"), F.col("g2")], F.xxhash64("g1", "g2")
    everywhere = F.array(*(F.lit(1) for _ in quota))
    open_ = materialize(_wished(groups, everywhere), "shard-open")
    wanted = _demand(open_, shards)
    n = sum(map(sum, wanted.values()))
    left, pieces, room = plan(wanted, quota)
    rest = []
    while any(map(sum, left.values())):
        taken = {m: [min(w, f) for w, f in zip(wanted.get(m, [0] * shards), free, strict=True)] for m, free in left.items()}
        limits = spark.createDataFrame([(m, s, t) for m, ts in taken.items() for s, t in enumerate(ts)], "members bigint, wish int, _limit bigint")
        tried = ranked(open_, ["members", "wish"], order, spread, n, "_rank").join(limits, ["members", "wish"], "left")
        tried = materialize(tried.withColumn("_moves", F.coalesce(F.col("_rank") < F.col("_limit"), F.lit(False))), "shard-round")
        rest.append(tried.where("_moves").select("g1", "g2", F.col("wish").alias("shard"), F.lit(None).cast("array<bigint>").alias("_pieces")))
        left = {m: [f - t for f, t in zip(free, taken[m], strict=True)] for m, free in left.items()}
        free = spark.createDataFrame([(m, f) for m, f in left.items()], "members bigint, _free array<bigint>")
        still = tried.where("not _moves").select("g1", "g2", "members", "votes")
        open_ = materialize(_wished(still.join(free, "members", "left"), F.col("_free")).drop("_free"), "shard-open")
        wanted = _demand(open_, shards)
    if pieces:
        cut_ = ranked(open_, ["members"], order, spread, n, "_rank")
        rows = spark.createDataFrame([(m, k, list(accumulate(p))) for m, k, p in pieces], "members bigint, _rank bigint, _pieces array<bigint>")
        rest.append(cut_.join(rows, ["members", "_rank"]).select("g1", "g2", F.lit(None).cast("int").alias("shard"), "_pieces"))
    out = open_.limit(0).select("g1", "g2", F.lit(0).alias("shard"), F.lit(None).cast("array<bigint>").alias("_pieces"))
    for one in rest:
        out = out.unionByName(one)
    return materialize(out, "shard-rest"), room  # written: Spark can then split a hot group in the join


def dealt(counts: Column, rank: Column) -> Column:
    """Shard of a rank where ``counts`` holds the running totals by shard."""
    return F.size(F.filter(counts, lambda u: u <= rank)).cast("int")


def shard_rows(df: DataFrame, shards: int = 16, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, size, text_crc32, shard, slot`` with counts at most one apart."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    g1, g2 = text_key(text)
    rows = df.select(F.col(id_col), (F.octet_length(text) + 1).cast("bigint").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), g1.alias("g1"), g2.alias("g2"))
    rows = materialize(rows, "shard-rows")
    n = rows.count()
    if n == 0:
        return rows.select(id_col, "size", "text_crc32", F.lit(0).alias("shard"), F.lit(0).cast("bigint").alias("slot"))
    order, spread = [F.col(id_col), F.col("g1"), F.col("g2")], F.xxhash64(id_col, "g2")
    start = F.pmod(F.xxhash64(F.lit("start"), id_col, "g2"), F.lit(shards))
    votes = F.array(*(F.count_if(start == s) for s in range(shards)))
    groups = rows.groupBy("g1", "g2").agg(F.count(F.lit(1)).alias("members"), votes.alias("votes")).where("members > 1")
    sent, room = propagate(materialize(groups, "shard-groups"), [n // shards + (s < n % shards) for s in range(shards)])
    columns = [id_col, "size", "text_crc32", "g1", "g2", "shard"]
    joined = materialize(rows.join(sent, ["g1", "g2"], "left").select(*columns, "_pieces"), "shard-linked")
    filler = ranked(joined.where("shard IS NULL AND _pieces IS NULL").withColumn("_all", F.lit(0)), ["_all"], order, spread, n, "_rank")
    filler = filler.withColumn("shard", dealt(F.array(*(F.lit(u).cast("bigint") for u in accumulate(room))), F.col("_rank")))
    placed = joined.where("shard IS NOT NULL").select(columns).unionByName(filler.select(columns))
    if not sent.where("_pieces is not null").isEmpty():
        parted = ranked(joined.where("_pieces IS NOT NULL"), ["g1", "g2"], order, spread, n, "_rank")
        placed = placed.unionByName(parted.withColumn("shard", dealt(F.col("_pieces"), F.col("_rank"))).select(columns))
    placed = materialize(placed, "shard-placed")
    out = ranked(placed, ["shard"], order, spread, max(1, n // shards), "slot")
    return out.select(id_col, "size", "text_crc32", "shard", "slot")


def cut(placed: DataFrame, text_key_cols: list[str]) -> DataFrame:
    """Rows of each group that lie outside the shard which holds most of it."""
    per = placed.groupBy(*text_key_cols, "shard").agg(F.count(F.lit(1)).alias("k"))
    return per.groupBy(*text_key_cols).agg((F.sum("k") - F.max("k")).alias("outside")).agg(F.sum("outside").alias("rows_cut"), F.count_if(F.col("outside") > 0).alias("groups_cut"))
