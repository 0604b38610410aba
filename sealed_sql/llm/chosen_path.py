"""Jaccard join of word shingles by chosen paths.

1. Every distinct text gets a minhash embedding of its shingle set: SKETCH positions, and RUNS root positions.
2. A root position with its value is a bucket.  In a bucket of more than LIMIT texts the set is split again on CHOICES positions of the
   embedding that the path chooses, and so on.  Two sets of similarity s stay together in a choice with probability s.  A pair at the
   threshold meets under about 0.8 * RUNS roots; through LEVELS levels of two choices it survives a root with probability 0.75, so all
   RUNS roots miss it with probability 1.5e-5 at worst, and 3e-6 where buckets are small.
3. Small buckets are brute-forced on the embedding; those that are still large at the last level, as pairs of blocks.  Each gives a
   spanning star per group of candidates, not all pairs.
4. Within each connected group of candidates (cut into pairs of blocks where large) the exact Jaccard similarity of all pairs is
   computed from the texts.  Every link is counted at both ends, and stars of linked texts give the classes.

Defined cases: a null text has no shingles and is a class of its own row; texts without words form a class with their exact copies only;
a text of fewer than five words is one shingle; equal texts are one node, counted as copies; repeated rows get equal results; equal ids
with different texts are different nodes.  All links are found within the candidate groups; RECALL sets the number of runs.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common, text_hash
from .components import components

WORDS, THRESHOLD = 5, 0.8
SKETCH, CHOICES, LIMIT, LEVELS = 64, 2, 4096, 5
#: Recall of a pair at the threshold that the runs have to reach, and the share of pairs there that a run catches at worst (see 2).
RECALL, CAUGHT = 0.99998, 0.75
RUNS = math.ceil(math.log(1 - RECALL) / math.log(1 - CAUGHT))
#: Agreeing positions from which a pair is a candidate: 4.5 standard deviations under the threshold.
CUT = round(SKETCH * (THRESHOLD - 4.5 * (THRESHOLD * (1 - THRESHOLD) / SKETCH) ** 0.5))
#: Texts and bytes of a block in the exact step.
BLOCK_TEXTS, BLOCK_BYTES = 512, 24_000_000
_SEEDS = text_hash.mix(np.arange(1, SKETCH + RUNS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))


def embed(s: np.ndarray) -> tuple[bytes, list[int]]:
    """Sketch (16 bits a position) and root values of a shingle set."""
    least = np.full(len(_SEEDS), np.iinfo(np.uint64).max, dtype=np.uint64)
    for i in range(0, len(s), 4096):
        np.minimum(least, text_hash.mix(s[None, i : i + 4096] ^ _SEEDS[:, None]).min(axis=1), out=least)
    least = text_hash.mix(least)
    return (least[:SKETCH] >> np.uint64(48)).astype("<u2").tobytes(), least[SKETCH:].view(np.int64).tolist()


def _nodes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        out = []
        for t in batch.column(2):
            s = text_hash.shingles(t.as_py())
            out.append((len(s), *(embed(s) if len(s) else (None, None))))
        n, sketch, roots = zip(*out, strict=True) if out else ((), (), ())
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), batch.column(3), pa.array(n, pa.int32()), pa.array(sketch, pa.binary()), pa.array(roots, pa.list_(pa.int64()))], names=["key", "node", "bytes", "n", "sketch", "roots"])


def _by_group(each: Callable[[list[pa.Array]], pa.RecordBatch | None], keys: int) -> Callable:
    """A mapInArrow function for sorted partitions: calls ``each`` on the rows of one group, whose first ``keys`` columns are equal."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest = None
        for batch in batches:
            part = pa.Table.from_batches([batch])
            part = pa.concat_tables([rest, part]).combine_chunks() if rest is not None else part
            ks = [part.column(i).to_numpy() for i in range(keys)]
            cut = np.flatnonzero(np.any([k[1:] != k[:-1] for k in ks], axis=0)) + 1 if part.num_rows else []
            at = 0
            for end in cut:
                if (out := each(part.slice(at, end - at))) is not None:
                    yield out
                at = int(end)
            rest = part.slice(at)
        if rest is not None and rest.num_rows and (out := each(rest)) is not None:
            yield out

    return run


def _stars(near: np.ndarray, who: list[bytes]) -> list[tuple[bytes, bytes]]:
    """Edges from a root to each other member, for every connected group of a symmetric boolean matrix."""
    left, out = np.ones(len(who), dtype=bool), []
    for root in range(len(who)):
        if not left[root]:
            continue
        left[root] = False
        front = np.array([root])
        while len(front):
            front = np.flatnonzero(near[front].any(axis=0) & left)
            left[front] = False
            out += [(who[root], who[i]) for i in front]
    return out


def _edges_of(out: list[tuple[bytes, bytes]]) -> pa.RecordBatch | None:
    return pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.binary()), pa.array([x[1] for x in out], pa.binary())], names=["u", "v"]) if out else None


def _candidates(group: pa.Table) -> pa.RecordBatch | None:
    """Columns g, i, j, blk, node, sketch."""
    if group.num_rows < 2:
        return None
    i, j = group.column(1)[0].as_py(), group.column(2)[0].as_py()
    blk, who = group.column(3).to_numpy(), group.column(4).to_pylist()
    m = np.frombuffer(b"".join(group.column(5).to_pylist()), dtype="<u2").reshape(-1, SKETCH)
    near = np.zeros((len(who), len(who)), dtype=bool)
    for a in range(0, len(who), 32):
        near[a : a + 32] = (m[a : a + 32, None, :] == m[None, :, :]).sum(axis=2, dtype=np.uint8) >= CUT
    if i != j:
        near &= blk[:, None] != blk[None, :]
    np.fill_diagonal(near, False)
    return _edges_of(_stars(near, who))


def _choice(level: int, c: int) -> Column:
    """Bucket of a text at the next level: the value at the c-th position that the path has chosen."""
    at = F.pmod(F.xxhash64("g", F.lit(level)) + F.lit(7 * c), F.lit(SKETCH)).cast("int")
    return F.xxhash64("g", at, F.expr("substring(sketch, {} * 2 + 1, 2)".format(f"cast(pmod(xxhash64(g, {level}) + {7 * c}, {SKETCH}) as int)")))


def _pairs_of_blocks(rows: DataFrame, blocks: Column, name: str) -> DataFrame:
    """Rows with i, j, blk: each row goes to every pair of blocks that holds its own."""
    rows = rows.withColumn("nb", blocks).withColumn("blk", F.pmod(F.xxhash64(name), F.col("nb")).cast("int"))
    other = F.explode(F.sequence(F.lit(0), (F.col("nb") - 1).cast("int")))
    return rows.withColumn("o", other).withColumn("i", F.least("blk", "o")).withColumn("j", F.greatest("blk", "o"))


def candidate_edges(nodes: DataFrame) -> DataFrame:
    """Spanning edges of the candidate groups."""
    active = nodes.select("node", "sketch", F.posexplode("roots").alias("run", "value")).select("node", "sketch", F.xxhash64("run", "value").alias("g"))
    todo = []
    for level in range(1, LEVELS + 1):
        sizes = active.groupBy("g").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
        held = common.materialize(active.join(sizes, "g"), "buckets")
        todo.append(held.where(F.col("size") <= LIMIT))
        large = held.where(F.col("size") > LIMIT)
        if large.isEmpty():
            break
        if level == LEVELS:
            todo.append(large)
            break
        active = large.select("node", "sketch", F.explode(F.array(*[_choice(level, c) for c in range(CHOICES)])).alias("g"))
    rows = todo[0]
    for t in todo[1:]:
        rows = rows.unionByName(t)
    rows = _pairs_of_blocks(rows, F.ceil(F.col("size") / LIMIT), "node")
    rows = rows.select("g", "i", "j", "blk", "node", "sketch").repartition("g", "i", "j").sortWithinPartitions("g", "i", "j")
    return rows.mapInArrow(_by_group(_candidates, 3), "u binary, v binary")


def similarity(sets: list[np.ndarray]) -> np.ndarray:
    """Exact Jaccard similarity of all pairs of non-empty sorted sets."""
    size = np.array([len(s) for s in sets], dtype=np.float64)
    owner = np.repeat(np.arange(len(sets)), size.astype(int))
    every = np.concatenate(sets)
    order = np.argsort(every, kind="stable")
    every, owner = every[order], owner[order]
    first = np.flatnonzero(np.concatenate([[True], every[1:] != every[:-1]]))
    count = np.diff(np.append(first, len(every)))
    shared = np.repeat(count > 1, count)
    column, owner = np.repeat(np.cumsum(count > 1) - 1, count)[shared], owner[shared]
    both = np.zeros((len(sets), len(sets)), dtype=np.float64)
    width = max(256, 8_000_000 // len(sets))
    cuts = np.searchsorted(column, np.arange(0, (column[-1] + 1 if len(column) else 0) + width, width))
    for a, b in zip(cuts[:-1], cuts[1:], strict=True):
        if b > a:
            x = np.zeros((len(sets), int(column[b - 1] - column[a]) + 1), dtype=np.float32)
            x[owner[a:b], column[a:b] - column[a]] = 1
            both += x @ x.T
    return both / (size[:, None] + size[None, :] - both)


def _links(group: pa.Table) -> pa.RecordBatch | None:
    """Columns g, i, j, blk, node, text: exact links, as (u, v, n): stars of linked texts with n null, and link counts with v null."""
    i, j = group.column(1)[0].as_py(), group.column(2)[0].as_py()
    seen: dict[bytes, int] = {}
    for at, node in enumerate(group.column(4).to_pylist()):
        seen.setdefault(node, at)
    who, rows = list(seen), list(seen.values())
    if len(who) < 2:
        return None
    blk = group.column(3).to_numpy()[rows]
    text = group.column(5)
    near = similarity([text_hash.shingles(text[r].as_py()) for r in rows]) >= THRESHOLD
    np.fill_diagonal(near, False)
    if i != j:
        near &= blk[:, None] != blk[None, :]
    n = near.sum(axis=1)
    stars = _stars(near, who)
    some = np.flatnonzero(n)
    u = [x[0] for x in stars] + [who[k] for k in some]
    if not u:
        return None
    return pa.RecordBatch.from_arrays([pa.array(u, pa.binary()), pa.array([x[1] for x in stars] + [None] * len(some), pa.binary()), pa.array([None] * len(stars) + n[some].tolist(), pa.int64())], names=["u", "v", "n"])


def join(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row: key, node (md5 of the text), class_node, class_id (least key of the class), n_links (different texts of similarity
    THRESHOLD or more) and n_copies (rows with this very text)."""
    common.ship(docs.sparkSession)
    node = F.unhex(F.md5(F.col(text).cast("binary")))
    rows = docs.select(F.col(key).alias("key"), node.alias("node"), F.col(text).alias("text"), F.octet_length(text).cast("long").alias("bytes"))
    kind = docs.schema[key].dataType.simpleString()
    every = common.materialize(rows.mapInArrow(_nodes, f"key {kind}, node binary, bytes long, n int, sketch binary, roots array<long>"), "nodes")
    reps = every.where("node is not null").groupBy("node").agg(F.min("key").alias("rep"), F.count(F.lit(1)).alias("n_copies"), F.first("bytes").alias("bytes"), F.first("n").alias("n"), F.first("sketch").alias("sketch"), F.first("roots").alias("roots"))
    reps = common.materialize(reps, "reps")
    groups = components(candidate_edges(reps.where("n > 0"))).join(reps.select("node", "rep", "bytes"), "node")
    groups = common.materialize(groups, "candidates")
    sizes = groups.groupBy("root").agg(F.count(F.lit(1)).alias("size"), F.sum("bytes").alias("total"))
    members = groups.join(sizes, "root").select("node", "rep", F.col("root"), F.greatest(F.ceil(F.col("size") / BLOCK_TEXTS), F.ceil(F.col("total") / BLOCK_BYTES)).alias("blocks"))
    members = members.withColumnRenamed("node", "__node")
    texts = rows.select("key", "node", "text").join(members.hint("merge"), (F.col("node") == F.col("__node")) & F.col("key").eqNullSafe(F.col("rep")))  # copies of a text meet by key
    pairs = _pairs_of_blocks(texts, F.col("blocks"), "node").select(F.xxhash64("root").alias("g"), "i", "j", "blk", "node", "text")
    links = pairs.repartition("g", "i", "j").sortWithinPartitions("g", "i", "j").mapInArrow(_by_group(_links, 3), "u binary, v binary, n long")
    links = common.materialize(links, "links")
    counts = links.where("n is not null").groupBy(F.col("u").alias("node")).agg(F.sum("n").alias("n_links"))
    classes = components(links.where("v is not null").select("u", "v"))
    known = reps.select("node", "rep", "n_copies").join(classes, "node", "left").join(counts, "node", "left")
    known = common.materialize(known.select("node", "rep", "n_copies", F.coalesce("root", "node").alias("class_node"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links")), "classes")
    ids = known.groupBy("class_node").agg(F.min("rep").alias("class_id"))
    known = known.join(ids, "class_node").select("node", "class_node", "class_id", "n_links", "n_copies")
    out = every.select("key", "node").join(known, "node", "left")
    alone = F.col("node").isNull()
    return out.select(F.col("key").alias(key), "node", "class_node", F.when(alone, F.col("key")).otherwise(F.col("class_id")).alias("class_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("n_copies", F.lit(1)).cast("long").alias("n_copies"))


def keep_one(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The rows of docs that stay: the one with the least key of each class (of repeated rows, one); rows with a null text all stay."""
    kept = join(docs, key, text).where("node is not null and " + f"`{key}` <=> class_id").select(F.col(key).alias("__k"), F.col("node").alias("__n")).distinct()
    numbered = docs.withColumn("__n", F.unhex(F.md5(F.col(text).cast("binary"))))
    stay = numbered.join(kept, (F.col(key).eqNullSafe(F.col("__k"))) & (numbered["__n"] == kept["__n"]), "left_semi")
    return stay.dropDuplicates([key, "__n"]).select(*docs.columns).unionByName(docs.where(F.col(text).isNull()))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join(common.table(spark, sf_dir, "documents")).select("doc_id", "class_id", "n_links", "n_copies")
