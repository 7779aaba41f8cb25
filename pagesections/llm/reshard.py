"""Resharding by minimum-cost flow.

Old shard sizes and new capacities make a transport problem in bytes; its cheapest flow says how many bytes of each
old shard go where.  Each old shard is a sequence of blocks (by hash bucket, in a second pass by size class first); running sums
over blocks turn the flow into block transfers, and only the blocks at a boundary are cut, between documents.  The hash
is of where a row stands, so rows alike in id or text spread over blocks, and blocks hold about BLOCK_ROWS rows each.

Defined cases: a null text has size 8; a null doc_id is an id like any other; ties and repeated rows get slots of their
own, in the order of where they stand; a very long text may leave its shard that much larger than the others; an empty
table gives an empty result; extra columns are not read by the placement, and :func:`rewrite` carries them.
"""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F, types as T

from .common import forget, new_path, places, settled, stored, table, written

OLD_SHARDS, SHARDS = 20, 24
#: Rows of a block, about.
BLOCK_ROWS = 5_000
LAW = "bytes"


def min_cost_flow(supply: list[int], capacity: list[int], cost) -> dict[tuple[int, int], int]:
    """Cheapest flow that sends all supply; cost(i, j) >= 0 is the price of a byte from i to j.

    Successive shortest paths with node potentials; every path fills an arc or empties a source, so their number
    follows the number of shards, not of bytes."""
    if sum(supply) > sum(capacity):
        raise ValueError("more supply than capacity")
    m, n = len(supply), len(capacity)
    price = [[cost(i, j) for j in range(n)] for i in range(m)]
    flow: dict[tuple[int, int], int] = {}
    left, room = list(supply), list(capacity)
    pot = [0] * (m + n)
    while any(left):
        dist, back = [None] * (m + n), [-1] * (m + n)
        heap = []
        for i in range(m):
            if left[i]:
                dist[i] = -pot[i]
                heap.append((dist[i], i))
        heapq.heapify(heap)
        done = [False] * (m + n)
        goal = -1
        while heap:
            d, u = heapq.heappop(heap)
            if done[u]:
                continue
            done[u] = True
            if u >= m and room[u - m]:
                goal = u
                break
            if u < m:
                arcs = ((m + j, price[u][j]) for j in range(n))
            else:
                arcs = ((i, -price[i][u - m]) for i in range(m) if flow.get((i, u - m)))
            for v, c in arcs:
                new = d + c + pot[u] - pot[v]
                if not done[v] and (dist[v] is None or new < dist[v]):
                    dist[v], back[v] = new, u
                    heapq.heappush(heap, (new, v))
        for v in range(m + n):
            pot[v] += min(dist[v], dist[goal]) if dist[v] is not None else dist[goal]
        path, v = [], goal
        while back[v] >= 0:
            path.append((back[v], v))
            v = back[v]
        amount = min(left[v], room[goal - m], *(flow[(b, a - m)] for a, b in path if a >= m))
        for a, b in path:
            key, sign = ((a, b - m), 1) if a < m else ((b, a - m), -1)
            flow[key] = flow.get(key, 0) + sign * amount
            if not flow[key]:
                del flow[key]
        left[v] -= amount
        room[goal - m] -= amount
    return flow


def even(total: int, shards: int) -> list[int]:
    return [total // shards + (j < total % shards) for j in range(shards)]


BLOCK = ["at", "_class", "_bucket"]


def _moved(rows: DataFrame, shards: int, old_shards: int, capacity) -> DataFrame:
    """rows with ``to``: where the cheapest flow from the sizes by ``at`` puts each, and ``_n``, its number in its block.

    A shard's running sum meets the flow's ends in the order stays first, then by number; a row goes where its middle
    falls."""
    blocks = rows.groupBy(*BLOCK).agg(F.sum("size").alias("_bytes"))
    supply = {r[0]: int(r[1]) for r in blocks.groupBy("at").agg(F.sum("_bytes")).collect()}  # a row a shard
    flow = min_cost_flow([supply.get(i, 0) for i in range(old_shards)], capacity(sum(supply.values()), shards), lambda i, j: int(i != j))
    cuts = []
    for i in range(old_shards):
        to = sorted((j for a, j in flow if a == i), key=lambda j: (j != i, j))
        ends, end = [], 0
        for j in to:
            end += flow[(i, j)]
            ends.append(end)
        cuts.append((i, ends[:-1], to or [i]))
    cuts = rows.sparkSession.createDataFrame(cuts, "at int, _ends array<long>, _to array<int>")
    in_shard = W.partitionBy("at").orderBy("_class", "_bucket").rowsBetween(W.unboundedPreceding, -1)
    starts = blocks.select(*BLOCK, F.coalesce(F.sum("_bytes").over(in_shard), F.lit(0)).alias("_start"))
    in_block = W.partitionBy(*BLOCK).orderBy("doc_id", "_file", "_row").rowsBetween(W.unboundedPreceding, 0)
    out = rows.join(starts, BLOCK).join(F.broadcast(cuts), "at")  # cuts: a row a shard; the windows keep the join's partitions
    out = out.withColumn("_n", F.count(F.lit(1)).over(in_block)).withColumn("_mid2", 2 * (F.col("_start") + F.sum("size").over(in_block)) - F.col("size"))
    out = out.withColumn("to", F.element_at("_to", F.size(F.filter("_ends", lambda e: 2 * e <= F.col("_mid2"))) + 1))
    return written(out.drop("_start", "_ends", "_to", "_mid2"), "placed")


def placement(docs: DataFrame, shards: int = SHARDS, old_shards: int = OLD_SHARDS, capacity=even, seed: int = 13) -> DataFrame:
    """doc_id, size, text_crc32, old_shard, shard, slot, _file, _row of every row.

    The first flow takes documents in hash order; the second, over small amounts, evens out what whole documents left
    uneven, and as a shard's small documents are then last in it, it is these that move and are cut between."""
    docs = stored(docs)
    buckets = max(8, -(-docs.count() // (BLOCK_ROWS * min(shards, old_shards))))
    text = F.coalesce("row.text", F.lit(""))
    h = F.xxhash64(F.lit(seed), "_file", "_row")
    sized = written(
        places(docs).select(F.col("row.doc_id").alias("doc_id"), (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"), "_file", "_row")
        .withColumn("old_shard", F.pmod(h, F.lit(old_shards)).cast("int")).withColumn("at", F.col("old_shard"))
        .withColumn("_class", F.lit(0))
        .withColumn("_bucket", F.pmod(F.shiftrightunsigned(h, 32), F.lit(buckets)).cast("int")),
        "sized",
    )
    first = _moved(sized, shards, old_shards, capacity)
    again = first.drop("_n", "_class").withColumn("at", F.col("to")).drop("to").withColumn("_class", -F.floor(F.log2("size")).cast("int"))
    rows = _moved(again, shards, shards, capacity)
    forget(sized)
    forget(first)
    parts = rows.groupBy("to", *BLOCK).agg(F.count("*").alias("_rows"), F.min("_n").alias("_first"))
    in_new = W.partitionBy("to").orderBy(*BLOCK).rowsBetween(W.unboundedPreceding, -1)
    parts = parts.select("to", *BLOCK, "_first", F.coalesce(F.sum("_rows").over(in_new), F.lit(0)).alias("_base"))
    out = rows.join(parts, ["to", *BLOCK])
    return out.select("doc_id", "size", "text_crc32", "old_shard", F.col("to").alias("shard"), (F.col("_base") + F.col("_n") - F.col("_first")).cast("long").alias("slot"), "_file", "_row")


def rewrite(docs: DataFrame, placed: DataFrame, path: str | None = None) -> str:
    """Writes the files of every shard that gains or loses rows under path/shard=N, in slot order; the others stay as
    they are.  ``placed`` is the placement of ``docs``, a :func:`stored` table."""
    if stored(docs) is not docs:
        raise ValueError("rewrite needs the stored table that was placed")
    path = path or new_path(docs.sparkSession, "shards")
    placed = written(placed.select("_file", "_row", "old_shard", "shard", "slot"), "placed")
    touched = placed.where("old_shard <> shard").select(F.explode(F.array("old_shard", "shard")).alias("shard")).distinct()  # number of shards at most
    to = written(placed.join(F.broadcast(touched), "shard", "left_semi").select("_file", "_row", "shard", "slot"), "touched")
    rows = settled(places(docs), to, "inner", 32)
    fields = [F.col(f"row.`{c}`").alias(f"{c}_before" if c in ("shard", "slot") else c) for c in docs.columns]
    rows = rows.select(*fields, "slot", "shard").repartitionByRange("shard", "slot").sortWithinPartitions("shard", "slot")
    rows.write.partitionBy("shard").parquet(path)
    return path


def resharded(docs: DataFrame, columns: list | None = None, **how) -> DataFrame:
    """The rows of ``docs`` as the new shards hold them: the files of touched shards are written and read back, a shard
    that the flow leaves as it was is read where it stands.  Adds shard, slot and old_shard.

    With ``columns``, these of a row as it is read go on, so that no text is shuffled that isn't asked for."""
    docs = stored(docs)
    placed = written(placement(docs, **how), "placement")
    kept = [f"{c}_before" if c in ("shard", "slot") else c for c in docs.columns]
    schema = T.StructType([T.StructField(k, f.dataType) for k, f in zip(kept, docs.schema)]).add("slot", T.LongType()).add("shard", T.IntegerType())
    back = docs.sparkSession.read.schema(schema).parquet(rewrite(docs, placed))
    olds = placed.select(F.col("shard").cast("int"), "slot", "old_shard")
    new = back.select(*(columns or kept), "shard", "slot").join(olds, ["shard", "slot"])
    moves = placed.where("old_shard <> shard").select(F.explode(F.array("old_shard", "shard")).alias("shard")).distinct()
    still = placed.join(F.broadcast(moves), "shard", "left_anti")
    if still.isEmpty():
        return new
    same = settled(places(docs), written(still.select("_file", "_row", "shard", "slot", "old_shard"), "still"), "inner", 32)
    fields = [F.col(f"row.`{c}`").alias(k) for c, k in zip(docs.columns, kept)]
    same = same.select(*fields, "shard", "slot", "old_shard").select(*(columns or kept), "shard", "slot", "old_shard")
    return new.unionByName(same)


def op9_reshard(spark: SparkSession, sf_dir: str) -> DataFrame:
    text = F.coalesce("text", F.lit(""))
    digest = ["doc_id", (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32")]
    rows = resharded(table(spark, sf_dir, "documents"), digest)
    return rows.select("doc_id", "size", "text_crc32", F.lit(LAW).alias("law"), "shard", F.col("slot").cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"), "old_shard")
