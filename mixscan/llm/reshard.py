"""Resharding by minimum-cost flow.

Rows lie in old shards; new shards have capacities. Each old shard is cut into blocks of rows sorted by size,
largest first. A network sends every block's rows either on to the shard of the same number (free) or through a
transfer hub to any shard (a row costs the block's mean bytes); shard arcs carry the capacities. Its minimum-cost
flow says how many rows each old shard hands over and how many each new shard takes in: what moves are the
smallest rows, so the fewest bytes. Transfers become intervals of a row's rank in its old shard, and ranks come
from one range sort of narrow rows (id, size, checksum) plus one offset per sorted block. Blocks are at most
BLOCKS_PER_SHARD an old shard, so what moves is the least up to the rounding of a block's mean size.

Defined results: a null text has size 16 and checksum 0; null ids are one id; repeated ids are placed apart; an empty
table gives no rows; other columns are ignored, or pass through when files are rewritten.
"""

from __future__ import annotations

import heapq
from collections import defaultdict

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from mixscan.llm.common import ordered_rows, partitions, stage, text_of, whole_row

#: Blocks of one old shard in the network: bounds the solver's work whatever the data.
BLOCKS_PER_SHARD = 32


class FlowNetwork:
    """Minimum-cost flow by successive shortest paths with node potentials. Costs are not negative."""

    def __init__(self) -> None:
        self.arcs: list[list] = []  # [head, residual capacity, cost]; the reverse arc is at index ^ 1
        self.out: dict[object, list[int]] = defaultdict(list)

    def arc(self, tail, head, capacity: int, cost: int) -> int:
        self.out[tail].append(len(self.arcs))
        self.arcs.append([head, capacity, cost])
        self.out[head].append(len(self.arcs))
        self.arcs.append([tail, 0, -cost])
        return len(self.arcs) - 2

    def flow_on(self, arc: int) -> int:
        return self.arcs[arc ^ 1][1]

    def solve(self, source, sink) -> tuple[int, int]:
        """Sends all it can; returns flow and cost."""
        potential: dict[object, int] = defaultdict(int)
        flow = cost = 0
        while True:
            dist, via, done, tick = {source: 0}, {}, set(), 0
            heap: list[tuple] = [(0, 0, source)]
            while heap:
                d, _, node = heapq.heappop(heap)
                if node in done:
                    continue
                done.add(node)
                for k in self.out[node]:
                    head, left, price = self.arcs[k]
                    if left > 0 and head not in done:
                        to = d + price + potential[node] - potential[head]
                        if head not in dist or to < dist[head]:
                            dist[head], via[head], tick = to, k, tick + 1
                            heapq.heappush(heap, (to, tick, head))
            if sink not in dist:
                return flow, cost
            far = max(dist.values())
            for node in list(self.out):
                potential[node] += dist.get(node, far)
            path, node = [], sink
            while node != source:
                path.append(via[node])
                node = self.arcs[via[node] ^ 1][0]
            amount = min(self.arcs[k][1] for k in path)
            for k in path:
                self.arcs[k][1] -= amount
                self.arcs[k ^ 1][1] += amount
                cost += amount * self.arcs[k][2]
            flow += amount


def plan_transfers(blocks: dict[int, list[tuple[int, int]]], n_shards: int, capacities: list[int] | None = None) -> tuple[list[tuple[int, int, int, int, int]], dict]:
    """blocks: for each old shard, (rows, bytes) of its blocks, largest rows first.

    New shards hold equal counts, at most one apart, or up to ``capacities`` rows each. Returns intervals (old, rank
    from, rank to, shard, slot of the first) and what the flow costs.
    """
    total = sum(r for b in blocks.values() for r, _ in b)
    if capacities is not None and (len(capacities) != n_shards or sum(capacities) < total):
        raise ValueError(f"{n_shards} capacities that hold {total} rows are needed")
    least, extra = divmod(total, n_shards)
    net = FlowNetwork()
    stay: dict[int, list[int]] = defaultdict(list)
    into: dict[int, int] = {}
    for old, parts in sorted(blocks.items()):
        for i, (rows, size) in enumerate(parts):
            net.arc("source", ("block", old, i), rows, 0)
            if old < n_shards:
                stay[old].append(net.arc(("block", old, i), ("shard", old), rows, 0))
            net.arc(("block", old, i), "hub", rows, max(1, round(size / max(1, rows))))
    for shard in range(n_shards):
        into[shard] = net.arc("hub", ("shard", shard), total, 0)
        net.arc(("shard", shard), "sink", least if capacities is None else capacities[shard], 0)
        if capacities is None:
            net.arc(("shard", shard), "spare", 1, 0)
    net.arc("spare", "sink", extra, 0)
    flow, cost = net.solve("source", "sink")
    assert flow == total
    kept = {old: sum(net.flow_on(a) for a in arcs) for old, arcs in stay.items()}
    cuts = [(old, 0, k, old, 0) for old, k in sorted(kept.items()) if k]
    room = [[shard, net.flow_on(a), kept.get(shard, 0)] for shard, a in sorted(into.items()) if net.flow_on(a)]
    for old, parts in sorted(blocks.items()):
        at, end = kept.get(old, 0), sum(r for r, _ in parts)
        while at < end:
            shard, left, slot = room[0]
            take = min(left, end - at)
            cuts.append((old, at, at + take, shard, slot))
            at, room[0][1], room[0][2] = at + take, left - take, slot + take
            if room[0][1] == 0:
                room.pop(0)
    return cuts, {"rows": total, "rows_moved": total - sum(kept.values()), "bytes_moved": cost}


def merged(parts: list[tuple[int, int]], most: int) -> list[tuple[int, int]]:
    """Neighbouring blocks joined until at most ``most`` are left."""
    step = -(-len(parts) // most)
    return [(sum(r for r, _ in parts[i : i + step]), sum(b for _, b in parts[i : i + step])) for i in range(0, len(parts), step)]


def reshard(rows: DataFrame, n_shards: int, capacities: list[int] | None = None) -> DataFrame:
    """rows: id, size, old (int), and more. Returns them with shard and slot; ``size`` decides what moves."""
    spark = rows.sparkSession
    narrow = stage(rows, "reshard-rows")
    order = [F.col("old"), F.col("size").desc(), F.col("id"), *(F.col(c) for c in rows.columns if c not in ("old", "size", "id"))]
    ranked = stage(ordered_rows(narrow.repartitionByRange(partitions(spark), *order).sortWithinPartitions(*order)), "reshard-sorted")
    # One row per sorted block: at most the tasks of the sort plus the old shards.
    found = ranked.groupBy("part", "old").agg(F.min("idx").alias("first"), F.count("*").alias("n"), F.sum("size").alias("bytes")).collect()
    offsets, done, parts = [], defaultdict(int), defaultdict(list)
    for r in sorted(found, key=lambda r: (r["old"], r["part"])):
        offsets.append((r["part"], r["old"], done[r["old"]] - r["first"]))
        done[r["old"]] += r["n"]
        parts[r["old"]].append((r["n"], r["bytes"]))
    cuts, _ = plan_transfers({old: merged(p, BLOCKS_PER_SHARD) for old, p in parts.items()}, n_shards, capacities)
    shift = spark.createDataFrame(offsets, "part long, old int, shift long")
    plan = spark.createDataFrame(cuts, "old int, low long, high long, shard int, base long")
    placed = ranked.join(F.broadcast(shift), ["part", "old"]).withColumn("rank", F.col("idx") + F.col("shift"))
    placed = placed.join(F.broadcast(plan), (placed["old"] == plan["old"]) & (F.col("rank") >= F.col("low")) & (F.col("rank") < F.col("high"))).drop(plan["old"])
    return placed.select(*rows.columns, "shard", (F.col("base") + F.col("rank") - F.col("low")).alias("slot"))


def shard_rows(docs: DataFrame, old: Column, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, size, crc and old shard of each document."""
    text = text_of(text_col)
    return docs.select(F.col(id_col).alias("id"), (F.octet_length(text) + 16).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("crc"), old.cast("int").alias("old"))


def rewrite_affected(spark: SparkSession, source: str, target: str, n_shards: int, capacities: list[int] | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Reshards a Parquet table laid out as source/shard=K and writes the shards that gain or lose rows to target/shard=K.

    Files of other shards stay where they are. Rows are known by their file and their place in it, so null and
    repeated ids are safe. Returns shard, rows, bytes, moved_in and rewritten of every new shard.
    """
    docs = spark.read.parquet(source)
    place = F.struct(F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row"))
    rows = docs.select(F.col(id_col).alias("id"), (F.octet_length(text_of(text_col)) + 16).cast("long").alias("size"), F.col("shard").cast("int").alias("old"), place.alias("place"))
    placed = stage(reshard(rows, n_shards, capacities).select("place", "size", "old", "shard"), "reshard-placed")
    moved = placed.filter("old <> shard")
    # as many as there are shards
    touched = sorted({r[0] for r in moved.select("shard").union(moved.select("old")).distinct().collect()})
    to = placed.filter(F.col("shard").isin(touched)).select("place", F.col("shard").alias("to"))
    payload = docs.filter(F.col("shard").isin(touched)).select(whole_row(docs.drop("shard")), place.alias("place"))
    dealt = payload.join(to, "place").repartition("to", F.pmod(F.xxhash64("place"), F.lit(partitions(spark))))
    dealt.select("row.*", F.col("to").alias("shard")).write.partitionBy("shard").parquet(target)
    per = placed.groupBy("shard").agg(F.count("*").alias("rows"), F.sum("size").alias("bytes"), F.count(F.when(F.col("old") != F.col("shard"), 1)).alias("moved_in"))
    return per.withColumn("rewritten", F.col("shard").isin(touched))


#: The old layout of the registered query: shards by a hash of the id.
OLD_SHARDS = 32


def assign_shards(docs: DataFrame, n_shards: int = 40, id_col: str = "doc_id") -> DataFrame:
    """The documents of OLD_SHARDS shards in ``n_shards``; a table without a shard column is taken to be dealt by a hash of its ids."""
    placed = reshard(shard_rows(docs, F.pmod(F.xxhash64(F.col(id_col).cast("long")), F.lit(OLD_SHARDS)), id_col), n_shards)
    return placed.select(
        F.col("id").cast("long").alias("doc_id"), "size", F.col("crc").alias("text_crc32"), F.lit("rows").alias("law"), "shard", "slot",
        F.lit(None).cast("int").alias("grown_shard"), F.col("old").alias("old_shard"),
    )
