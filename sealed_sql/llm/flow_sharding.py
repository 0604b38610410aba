"""Resharding by minimum-cost flow.

The old shards are stored files.  Rows are known by their file and their place in it, so no text is shuffled: a first scan takes the
sizes, and every BLOCK_ROWS consecutive rows of a file are a block.  From the bytes of the old shards and the capacities of the new ones
a minimum-cost flow (a byte that stays costs 0, one that moves costs 1) says how many bytes go from which old to which new shard.  Each
flow takes the next stretch of the old shard's files, so whole stretches of blocks move.  Only the blocks near the cuts between two
flows are dealt row by row, largest first, to the shard that lacks most, so the shards end within about one small row of each other.

Only files with a row that changes its shard are rewritten; the others stay as they are and are read from where they are.  A rewritten
stretch is scanned by one task and goes to one shard, so a task writes few files.  The driver solves a flow over (old shards x new
shards) numbers and deals the rows of a bounded number of blocks (at most NEAR on either side of each cut); everything that grows with
rows, blocks or files is a DataFrame.

Defined cases: null texts have no bytes and size 1; empty tables give no rows; equal ids, equal texts and repeated rows are rows of
their own; columns named shard or slot are replaced; a table that is not stored in files is written to the shared folder first.
"""

from __future__ import annotations

import heapq
from collections import deque
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import common

SHARDS, OLD_SHARDS, BLOCK_ROWS = 8, 8, 500
#: Blocks on either side of a cut that may be dealt row by row, as far as the largest row reaches.
NEAR = 8
#: Files up to which the table of stretches is broadcast (a few stretches of 24 bytes a file).
BROADCAST_FILES = 200_000
_FILE, _ROW = "__file", "__row"


def min_cost_flow(supply: dict[int, int], capacity: dict[int, int]) -> dict[tuple[int, int], int]:
    """Units from each source to each sink with the fewest moved (source != sink); total supply must not exceed total capacity.

    Successive cheapest augmenting paths on the bipartite residual graph.
    """
    flow = {(i, j): 0 for i in supply for j in capacity}
    left, room = dict(supply), dict(capacity)
    while True:
        cost: dict[tuple[str, int], float] = {("s", i): 0 for i in supply if left[i] > 0}
        if not cost:
            return {k: v for k, v in flow.items() if v}
        came: dict[tuple[str, int], tuple[str, int] | None] = {n: None for n in cost}
        queue = deque(cost)
        while queue:  # shortest paths with negative residual arcs
            kind, at = n = queue.popleft()
            if kind == "s":
                arcs = [(("t", j), float(j != at)) for j in capacity]
            else:
                arcs = [(("s", i), -float(i != at)) for i in supply if flow[i, at] > 0]
            for m, c in arcs:
                if cost[n] + c < cost.get(m, 1e18):
                    cost[m], came[m] = cost[n] + c, n
                    if m not in queue:
                        queue.append(m)
        ends = [("t", j) for j in capacity if room[j] > 0 and ("t", j) in cost]
        if not ends:
            raise ValueError("the capacities are too small")
        end = min(ends, key=lambda n: (cost[n], n[1]))
        path, n = [end], end
        while came[n] is not None:
            n = came[n]
            path.append(n)
        path.reverse()
        arcs = list(zip(path, path[1:], strict=False))
        most = min([left[path[0][1]], room[end[1]], *[flow[b[1], a[1]] for a, b in arcs if a[0] == "t"]])
        for a, b in arcs:
            if a[0] == "s":
                flow[a[1], b[1]] += most
            else:
                flow[b[1], a[1]] -= most
        left[path[0][1]] -= most
        room[end[1]] -= most


def _shares(total: int, parts: list[int]) -> dict[int, int]:
    """Whole numbers that add up to total, equal but for one."""
    return {p: total * (k + 1) // len(parts) - total * k // len(parts) for k, p in enumerate(parts)}


def stored(docs: DataFrame) -> DataFrame:
    """docs with the file and the place in it of every row.  Only the whole rows of a scan stand gapless in their files; any other table is written first."""
    node = docs._jdf.queryExecution().analyzed()
    while node.getClass().getSimpleName() in ("Project", "SubqueryAlias"):
        node = node.child()
    if node.getClass().getSimpleName() != "LogicalRelation":
        docs = common.materialize(docs, "unsharded")
    return docs.select("*", F.col("_metadata.file_path").alias(_FILE), F.col("_metadata.row_index").alias(_ROW))


def file_shard(path: Column, shards: int = OLD_SHARDS) -> Column:
    """An old layout: files dealt by name."""
    return F.pmod(F.crc32(F.element_at(F.split(path, "/"), -1).cast("binary")), F.lit(shards)).cast("int")


def folder_shard(path: Column) -> Column:
    """The layout that this operator and ``partitionBy("shard")`` write: shard=3/..."""
    return F.regexp_extract(path, r"/shard=(\d+)/", 1).cast("int")


def _cuts(flow: dict[tuple[int, int], int], olds: list[int]) -> dict[int, list[tuple[int, int]]]:
    """Per old shard the stretches (end byte, new shard) in order: what stays first, then the transfers."""
    out = {}
    for i in olds:
        at, steps = 0, []
        for j in sorted({j for a, j in flow if a == i}, key=lambda j: (j != i, j)):
            at += flow[i, j]
            steps.append((at, j))
        out[i] = steps
    return out


def _by_old(values: dict[int, list], kind: str) -> Column:
    """A literal array per old shard."""
    return F.element_at(F.create_map(*[x for i, v in values.items() for x in (F.lit(i), F.array(*map(F.lit, v)).cast(f"array<{kind}>"))]), F.col("old"))


def deal(rows: list[tuple[int, int, int]], need: dict[int, int]) -> list[int]:
    """New shard of each row (old shard, size, order): largest first; a row stays if its shard has room for it, else the neediest gets it."""
    out, left = [0] * len(rows), dict(need)
    heap = [(-n, j) for j, n in left.items()]
    heapq.heapify(heap)
    for k in sorted(range(len(rows)), key=lambda k: (-rows[k][1], rows[k][2])):
        old, size, _ = rows[k]
        if left.get(old, -1) >= size:
            j = old
        else:
            while -heap[0][0] != left[heap[0][1]]:  # entries of shards that have got rows since
                heapq.heapreplace(heap, (-left[heap[0][1]], heap[0][1]))
            j = heap[0][1]
        out[k] = j
        left[j] -= size
    return out


def plan(docs: DataFrame, old: Callable[[Column], Column] = file_shard, text: str = "text", shards: int = SHARDS) -> tuple[DataFrame, DataFrame, DataFrame, dict]:
    """(rows, files, singles, report) for ``stored`` rows.

    files: file, whether it is touched, and its stretches (from row, old, shard, first slot).  singles: file, row, shard and slot of the
    rows that are dealt one by one.  report: bytes of each new shard, and bytes moved against the least possible.
    """
    spark = docs.sparkSession
    rows = docs.select(_FILE, _ROW, (F.coalesce(F.octet_length(text), F.lit(0)).cast("long") + 1).alias("size"))
    rows = common.materialize(rows, "row-sizes")
    blocks = rows.groupBy(_FILE, F.floor(F.col(_ROW) / BLOCK_ROWS).cast("long").alias("block")).agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("n"), F.max("size").alias("top"))
    blocks = common.materialize(blocks.withColumn("old", F.coalesce(old(F.col(_FILE)), F.lit(0))), "blocks")
    head = blocks.agg(F.sum("bytes"), F.count(F.lit(1)), F.max("top")).first()
    news, nothing = list(range(shards)), spark.createDataFrame([], f"{_FILE} string, {_ROW} long, shard int, slot long")
    sums = {r["old"]: r["b"] for r in blocks.groupBy("old").agg(F.sum("bytes").alias("b")).collect()}  # a row per old shard
    if not sums:
        return rows, spark.createDataFrame([], f"{_FILE} string, touched boolean, stretches array<struct<start:long,shard:int,slot:long>>"), nothing, {"bytes": {}, "moved": 0, "least": 0}
    total, count, top = head
    olds, goal = sorted(sums), _shares(total, news)
    cuts = _cuts(min_cost_flow(sums, goal), olds)
    reach = min(top, NEAR * max(1, total // count))

    # bytes before each file of its old shard, then before each block of its file: no window holds more than files of a shard or blocks of a file
    files = blocks.groupBy("old", _FILE).agg(F.sum("bytes").alias("bytes"))
    files = files.select(_FILE, F.coalesce(F.sum("bytes").over(W.partitionBy("old").orderBy(_FILE).rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("ahead"))
    inside = F.coalesce(F.sum("bytes").over(W.partitionBy(_FILE).orderBy("block").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    at = blocks.withColumn("inside", inside).join(files, _FILE).withColumn("at", F.col("ahead") + F.col("inside")).drop("ahead", "inside")
    ends = _by_old({i: [e for e, _ in s] for i, s in cuts.items()}, "bigint")
    to = _by_old({i: [j for _, j in s] for i, s in cuts.items()}, "int")
    inner = _by_old({i: [e for e, _ in s[:-1]] for i, s in cuts.items()}, "bigint")
    middle = F.col("at") + F.col("bytes") / 2
    shard = F.get(to, F.least(F.size(F.filter(ends, lambda e: e < middle)), F.size(ends) - 1))
    near = F.exists(inner, lambda e: (e >= F.col("at") - reach) & (e <= F.col("at") + F.col("bytes") + reach))
    at = common.materialize(at.select(_FILE, "block", "old", "bytes", "n", shard.alias("shard"), near.alias("near")), "placed-blocks")

    # rows near the cuts: at most (old + new shards) cuts of 2 * NEAR + 2 blocks or so
    have = {r["shard"]: r["b"] for r in at.where("not near").groupBy("shard").agg(F.sum("bytes").alias("b")).collect()}  # a row per new shard
    keyed = rows.withColumn("block", F.floor(F.col(_ROW) / BLOCK_ROWS).cast("long"))
    few = keyed.join(F.broadcast(at.where("near").select(_FILE, "block", "old")), [_FILE, "block"]).select(_FILE, _ROW, "old", "size").orderBy("old", _FILE, _ROW).collect()
    dealt = deal([(r["old"], r["size"], k) for k, r in enumerate(few)], {j: goal[j] - have.get(j, 0) for j in news})
    whole = at.where("not near").groupBy("shard", "old", _FILE).agg(F.sum("n").alias("n"))
    counts = {r["shard"]: r["n"] for r in whole.groupBy("shard").agg(F.sum("n").alias("n")).collect()}  # a row per new shard
    singles, report = [], {"bytes": {j: have.get(j, 0) for j in news}}
    for r, j in zip(few, dealt, strict=True):
        singles.append((r[_FILE], r[_ROW], j, counts.get(j, 0)))
        counts[j] = counts.get(j, 0) + 1
        report["bytes"][j] += r["size"]
    moved = at.where("not near and old <> shard").agg(F.sum("bytes")).first()[0] or 0
    report |= {"moved": moved + sum(r["size"] for r, j in zip(few, dealt, strict=True) if r["old"] != j), "least": total - sum(min(sums.get(j, 0), goal[j]) for j in news)}

    # first slots: before each file of its shard, then before each stretch of the file
    base = whole.select("shard", _FILE, F.coalesce(F.sum("n").over(W.partitionBy("shard").orderBy("old", _FILE).rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("base"))
    before = F.coalesce(F.sum("n").over(W.partitionBy(_FILE, "shard").orderBy("block").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    steps = at.where("not near").withColumn("within", before).withColumn("last", F.lag(F.struct("block", "shard")).over(W.partitionBy(_FILE).orderBy("block")))
    steps = steps.where(F.col("last").isNull() | (F.col("last.block") != F.col("block") - 1) | (F.col("last.shard") != F.col("shard"))).join(base, ["shard", _FILE])
    steps = steps.groupBy(_FILE).agg(F.sort_array(F.collect_list(F.struct((F.col("block") * BLOCK_ROWS).alias("start"), "shard", (F.col("base") + F.col("within")).alias("slot")))).alias("stretches"))
    singles = spark.createDataFrame(singles, nothing.schema) if singles else nothing
    moving = at.where("not near and old <> shard").select(_FILE).unionByName(singles.withColumn("old", F.coalesce(old(F.col(_FILE)), F.lit(0))).where("old <> shard").select(_FILE)).distinct().withColumn("touched", F.lit(True))
    files = at.select(_FILE).distinct().join(steps, _FILE, "left").join(moving, _FILE, "left").select(_FILE, F.coalesce("touched", F.lit(False)).alias("touched"), "stretches")
    return rows, common.materialize(files, "stretches"), singles, report


def reshard(docs: DataFrame, folder: str, old: Callable[[Column], Column] = file_shard, text: str = "text", shards: int = SHARDS) -> DataFrame:
    """The rows of docs with shard and slot.  Files with a moving row are rewritten under folder (shard=0/, shard=1/, ...) and read back; the
    rows of the others come from where they are."""
    spark = docs.sparkSession
    docs = stored(docs.drop("shard", "slot"))
    columns = [F.col(f"`{f.name}`") for f in docs.schema if f.name not in (_FILE, _ROW)]
    _, files, singles, _ = plan(docs, old, text, shards)
    files = files.select(F.col(_FILE).alias("__f"), F.col("touched").alias("__t"), F.col("stretches").alias("__s"))
    single = singles.select(F.col(_FILE).alias("__g"), F.col(_ROW).alias("__r"), F.struct("shard", "slot").alias("__one"))
    small = files.count() <= BROADCAST_FILES
    rows = docs.join(F.broadcast(files) if small else files, F.col(_FILE) == F.col("__f"))
    rows = rows.join(F.broadcast(single), (F.col(_FILE) == F.col("__g")) & (F.col(_ROW) == F.col("__r")), "left")
    step = F.element_at(F.filter("__s", lambda s: s["start"] <= F.col(_ROW)), -1)
    rows = rows.withColumn("__step", F.when(F.col("__one").isNull(), step))
    rows = rows.select(*columns, "__t", F.coalesce("__one.slot", F.col("__step.slot") + F.col(_ROW) - F.col("__step.start")).alias("slot"), F.coalesce("__one.shard", "__step.shard").alias("shard"))
    rows.where("__t").drop("__t").write.partitionBy("shard").parquet(folder)
    kept = rows.where("not __t").drop("__t")
    return spark.read.schema(kept.schema).parquet(folder).select(*[F.col(f"`{c}`") for c in kept.columns]).unionByName(kept)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = reshard(common.table(spark, sf_dir, "documents").select("doc_id", "text"), common.shared_path(spark, "shards"))
    size = F.coalesce(F.octet_length("text"), F.lit(0)).cast("long") + 1
    return out.select("doc_id", size.alias("size"), F.crc32(F.coalesce("text", F.lit("")).cast("binary")).alias("text_crc32"), F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
