"""Linking items through signature buckets: candidates, confirmation and distributed union-find.

Items are distinct contents with band keys; a bucket holds the items with an equal key. First every member of a
bucket is compared with the bucket's leader, which costs a row per member whatever the bucket's size, and the links
found are joined into components. In buckets that then still span components, the members outside the largest one
are compared with all the others in blocks that hold the contents and give the exact size of every intersection. A
pair never becomes a row there, and of the links in a block only those leave it that join what was apart. So no link
between two items of a bucket is lost, and a large group of copies costs about a row per member.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from copy import copy
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mixscan.llm.common import released, stage, unstage

#: Members of a bucket that are compared by their sketches in one block.
BLOCK = 1024
#: Pairs of one leader that are confirmed together.
CHUNK = 64
#: Locators or keys that may be broadcast, of some 40 bytes each.
BROADCAST_ITEMS = 200_000
#: A key with more than 1/HOT_PARTS of all rows is hot, so fewer than HOT_PARTS are.
HOT_PARTS = 1000
#: Members, and characters of theirs, that are compared by their contents in one block.
SET_BLOCK, SET_BYTES = 512, 1 << 24


def join_counted(rows: DataFrame, side: DataFrame, key: str, total: int, how: str = "left") -> DataFrame:
    """Join on ``key``, left or inner; side has ``n``, the rows of each key. Hot keys, fewer than HOT_PARTS, are broadcast."""
    hot = F.col("n") * HOT_PARTS > total
    tagged = side.withColumn("_found", F.lit(True))
    first = rows.join(F.broadcast(tagged.filter(hot)), key, "left")
    rest = first.filter("_found is null").select(*rows.columns).join(tagged.filter(~hot), key, how)
    return first.filter("_found").unionByName(rest).drop("_found", "n")


def _forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A task's edges joined by union-find: each node with the smallest of its tree, so at most one row a node."""
    top: dict[int, int] = {}

    def find(n: int) -> int:
        top.setdefault(n, n)
        while top[n] != n:
            top[n] = top[top[n]]
            n = top[n]
        return n

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            a, b = find(a), find(b)
            top[max(a, b)] = min(a, b)
    rows = [(n, find(n)) for n in top if find(n) != n]
    yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.int64()) for i in (0, 1)], names=["u", "v"])


def components(edges: DataFrame, tag: str) -> DataFrame:
    """node, comp: the smallest node reachable over ``edges`` (a, b).

    Each task joins the edges it has. Then large-star and small-star steps run, each round's tasks joining what they
    hold once more, until all trees are stars: every node points at one other, which points at none.
    """
    edges = stage(edges.select("a", "b").filter("a <> b").mapInArrow(_forest, "u long, v long"), f"{tag}-edges")
    while True:
        ends = edges.groupBy("u").agg(F.min("v").alias("low"), F.max("v").alias("high"))
        pointed = edges.select(F.col("v").alias("u")).distinct()
        if not ends.filter("low <> high").select("u").union(ends.select("u").join(pointed, "u", "left_semi")).limit(1).count():
            break
        both = edges.union(edges.select("v", "u"))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.filter("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        # every u now has smaller neighbours only
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).union(least).filter("u <> v")
        old, edges = edges, stage(small.mapInArrow(_forest, "u long, v long"), f"{tag}-edges")
        unstage(old)
    nodes = edges.select(F.col("u").alias("node"), F.col("v").alias("comp"))
    return nodes.union(edges.select("v", "v")).distinct()


def sketch_limit(similarity: float, samples: int, bits: int) -> int:
    """Differing bits up to which a pair of ``similarity`` or more can be: five deviations of the samples, and two of the folding."""
    low = similarity - 5 * (similarity * (1 - similarity) / samples) ** 0.5
    toggles = 2 * samples * (1 - low)
    return round(bits / 2 * (1 - (1 - 2 / bits) ** toggles) + bits**0.5)


def differing(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda s, x: s + x)


@dataclass
class Candidates:
    """pairs: a (leader), b (member), n (the most rows of a bucket that has both). shared: key, item, of buckets with more than two rows, from ``staged``."""

    pairs: DataFrame
    shared: DataFrame
    staged: list[DataFrame]


def candidates(signed: DataFrame, keys: list[str], tag: str) -> Candidates:
    """signed (staged): item and columns of band keys (array<long>). Items may repeat, with their keys or with none.

    One column of keys is exchanged at a time, so the shuffle never holds all bands. Keys are counted in each task
    first, so a key that many items have is a row for each task.
    """
    pairs, shared, bucketed = [], [], []
    for column in keys:
        members = signed.select("item", F.explode(column).alias("key"))
        counted = members.groupBy("key").agg(F.min("item").alias("leader"), F.max("item").alias("last"), F.count("*").alias("n"))
        buckets = stage(counted.filter("leader < last"), f"{tag}-buckets")
        more = buckets.filter("n > 2").select("key", "leader", "n")
        small = more.count() <= BROADCAST_ITEMS
        held = stage(members.join(F.broadcast(more) if small else more, "key").distinct(), f"{tag}-shared")
        bucketed.append(buckets)
        pairs += [buckets.filter("n = 2").select("leader", "last", "n"), held.filter("item <> leader").select("leader", "item", "n")]
        shared.append(held)
    every = reduce(DataFrame.union, pairs).toDF("a", "b", "n").groupBy("a", "b").agg(F.max("n").alias("n"))
    found = Candidates(stage(every, f"{tag}-pairs"), reduce(DataFrame.union, [s.select("key", "item") for s in shared]), shared)
    unstage(*bucketed)
    return found


#: Members of a key in one pack from which on they are counted, not exchanged.
CROWD = 64
#: What a row of packs holds: keys and items of one part; those of crowded keys; crowded keys of one part with least and greatest item and number.
LISTED, CROWDED, COUNTED = 1, 2, 3


def packs(items: np.ndarray, keys: np.ndarray, parts: int) -> list[tuple[int, int, bytes]]:
    """kind, part and data of items (signed) and their keys (a row for each item). A key's high bits say its part, so sorted keys are cut, not dealt."""
    flat = keys.view(np.uint64).ravel()
    order = np.argsort(flat)
    flat, item = flat[order], items[order // keys.shape[1]]
    limits = ((np.arange(parts + 1, dtype=np.uint64) << np.uint64(32)) + np.uint64(parts - 1)) // np.uint64(parts)
    limits = limits[1:-1] << np.uint64(32)
    joined = lambda columns, a, b: b"".join(c[a:b].tobytes() for c in columns)
    out = []

    def cut(kind: int, *columns: np.ndarray) -> None:
        ends = [0, *np.searchsorted(columns[0], limits).tolist(), len(columns[0])]
        out.extend((kind, part, joined(columns, a, b)) for part, (a, b) in enumerate(zip(ends, ends[1:])) if a < b)

    first = np.flatnonzero(np.concatenate([[True], flat[1:] != flat[:-1]]))
    n = np.diff(np.append(first, len(flat)))
    if (many := n > CROWD).any():
        cut(COUNTED, flat[first[many]], np.minimum.reduceat(item, first)[many], np.maximum.reduceat(item, first)[many], n[many])
        crowded = np.repeat(many, n)
        out.append((CROWDED, 0, joined((flat[crowded], item[crowded]), None, None)))
        flat, item = flat[~crowded], item[~crowded]
    cut(LISTED, flat, item)
    return out


def _numbers(data: pa.Array, columns: int) -> list[np.ndarray]:
    """The columns of several packs."""
    held = [np.frombuffer(x.as_buffer(), np.int64).reshape(columns, -1) for x in data]
    return list(np.concatenate(held, axis=1)) if held else [np.empty(0, np.int64)] * columns


def _buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """part (sorted), kind, data. The listed members of buckets with several items; a crowded key also has a row without an item."""
    for g in grouped(batches, ["part"]):
        counted = g.column("kind").to_numpy() == COUNTED
        of = lambda rows: g.column("data").filter(pa.array(rows))  # noqa: B023, E731
        key, item = _numbers(of(~counted), 2)
        crowds = _numbers(of(counted), 4)
        both = np.concatenate([key, crowds[0]])
        order = np.argsort(both)
        again = both[order][1:] == both[order][:-1]
        some = order[np.append(again, False) | np.insert(again, 0, False) | (order >= len(key))] if len(order) else order
        hot = some >= len(key)
        low, high = (np.concatenate([item, x])[some] for x in crowds[1:3])
        n, key = np.concatenate([np.ones(len(key), np.int64), crowds[3]])[some], both[some]
        # of a member that comes twice, one counts
        order = np.lexsort((low, hot, key))
        key, hot, low, high, n = (x[order] for x in (key, hot, low, high, n))
        kept = np.ones(len(key), bool)
        kept[1:] = hot[1:] | (key[1:] != key[:-1]) | (low[1:] != low[:-1])
        key, hot, low, high, n = (x[kept] for x in (key, hot, low, high, n))
        if not len(key):
            continue
        first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        size = np.diff(np.append(first, len(key)))
        leader, last, rows, crowd = (np.repeat(f.reduceat(x, first), size) for f, x in ((np.minimum, low), (np.maximum, high), (np.add, n), (np.logical_or, hot)))
        # one row tells of a crowded key
        told = hot & ~np.insert(hot[:-1] & (key[1:] == key[:-1]), 0, False)
        use = (leader < last) & (~hot | told)
        yield pa.RecordBatch.from_arrays([pa.array(key[use]), pa.array(low[use], mask=hot[use]), pa.array(leader[use]), pa.array(rows[use]), pa.array(crowd[use])], names=["key", "item", "leader", "n", "crowd"])


def _unpacked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        yield pa.RecordBatch.from_arrays([pa.array(x) for x in _numbers(batch.column(0), 2)], names=["key", "item"])


def packed_candidates(packed: DataFrame, columns: list[str], tag: str) -> Candidates:
    """packed (staged): kind, part and columns of packs, of which a row has one. Items may repeat.

    As ``candidates``, but keys and items cross the cluster as sorted arrays, without a row for each. Members of a key that a pack
    has more than CROWD of stay where they are; a row tells of them, and they join the bucket afterwards.
    """
    pairs, shared, bucketed = [], [], []
    for column in columns:
        here = packed.filter(F.col(column).isNotNull()).select("kind", "part", F.col(column).alias("data"))
        dealt = here.filter(F.col("kind") != CROWDED).repartition("part").sortWithinPartitions("part")
        found = stage(dealt.mapInArrow(released(_buckets), "key long, item long, leader long, n long, crowd boolean"), f"{tag}-buckets")
        bucketed.append(found)
        held = found.filter("not crowd").select("key", "item", "leader", "n")
        told = found.filter("crowd and item is null").select("key", "leader", "n")
        if crowds := told.count():
            members = here.filter(F.col("kind") == CROWDED).select("data").mapInArrow(_unpacked, "key long, item long")
            members = members.union(found.filter("crowd and item is not null").select("key", "item")).distinct()
            more = stage(members.join(F.broadcast(told) if crowds <= BROADCAST_ITEMS else told, "key"), f"{tag}-crowds")
            bucketed.append(more)
            held = held.union(more.select("key", "item", "leader", "n"))
        pairs.append(held.filter("item <> leader").select("leader", "item", "n"))
        shared.append(held.filter("n > 2").select("key", "item"))
    every = reduce(DataFrame.union, pairs).toDF("a", "b", "n").groupBy("a", "b").agg(F.max("n").alias("n"))
    return Candidates(stage(every, f"{tag}-pairs"), reduce(DataFrame.union, shared), bucketed)


def _confirmed(pairs: DataFrame, bodies: DataFrame, content: Callable[[str], np.ndarray], percent: int) -> DataFrame:
    """Links (a, b) that join the same nodes as the pairs (a, b, n) with similar contents. A leader's content travels about once per CHUNK pairs."""
    parts = F.greatest(F.lit(1.0), F.pow(F.lit(2.0), F.ceil(F.log2(F.col("n") / F.lit(CHUNK))))).cast("long")
    dealt = pairs.select("a", "b", F.xxhash64("a", parts, F.pmod(F.xxhash64("b"), parts)).alias("chunk"))
    asked = dealt.select("chunk", "a", F.col("b").alias("item"), F.lit(1).alias("role")).union(dealt.select("chunk", "a", F.col("a").alias("item"), F.lit(0)).distinct())
    rows = asked.join(bodies, "item").select("chunk", "a", "role", "item", F.col("item").alias("comp"), (F.col("role") == 0).alias("asks"), "body")
    return _compared(rows.repartition("chunk").sortWithinPartitions("chunk", "a"), ["chunk", "a"], content, percent)


def _spanning(members: DataFrame, total: int, rows: int, size: int = 0) -> DataFrame:
    """members: key, item, comp, size and more. Those in buckets that span components, with asks (outside the largest one) and their blocks.

    Of buckets with the same members (their number, size and a 64-bit hash are equal) one is taken. A block (qb, db) holds some ``rows`` members that ask (role 0) and some that answer (role 1), and ``size`` of each
    if given. All members answer.
    """
    of = members.groupBy("key", "comp").agg(F.count("*").alias("m"), F.sum("size").alias("s"), F.bit_xor(F.xxhash64("item")).alias("x"))
    per = of.groupBy("key").agg(F.max(F.struct("m", "comp", "s")).alias("top"), F.sum("m").alias("m"), F.sum("s").alias("s"), F.bit_xor("x").alias("x"), F.count("*").alias("k"))
    per = per.filter("k > 1").groupBy("m", "s", "x").agg(F.min(F.struct("key", "top")).alias("one")).select("m", "s", "one.*")
    blocks = lambda m, s: F.greatest(F.ceil(m / F.lit(rows)), F.ceil(s / F.lit(size)) if size else F.lit(1)).cast("int")
    per = per.select("key", F.col("top.comp").alias("main"), F.col("m").alias("n"), blocks(F.col("m"), F.col("s")).alias("n_db"), blocks(F.col("m") - F.col("top.m"), F.col("s") - F.col("top.s")).alias("n_qb"))
    return join_counted(members, per, "key", total, "inner").withColumn("asks", F.col("comp") != F.col("main")).drop("main")


def _blocked(members: DataFrame, held: list[str]) -> DataFrame:
    place = lambda q, d, role: F.struct(q.cast("int").alias("qb"), d.cast("int").alias("db"), F.lit(role).alias("role"))
    of = lambda n, seed: F.pmod(F.xxhash64("item", F.lit(seed)), F.col(n))
    answers = F.transform(F.sequence(F.lit(0), F.col("n_qb") - 1), lambda q: place(q, of("n_db", 1), 1))
    asks = F.transform(F.sequence(F.lit(0), F.col("n_db") - 1), lambda d: place(of("n_qb", 2), d, 0))
    places = F.when(F.col("asks"), F.concat(answers, asks)).otherwise(answers)
    rows = members.select("key", F.explode(places).alias("p"), "item", "comp", "asks", *held).select("key", "p.*", "item", "comp", "asks", *held)
    return rows.repartition("key", "qb", "db").sortWithinPartitions("key", "qb", "db")


class _Block:
    """Rows of blocks: who asks, who answers, and which pairs are to be compared."""

    def __init__(self, g: pa.RecordBatch):
        self.item, self.comp, self.asks = (g.column(c).to_numpy(zero_copy_only=False) for c in ("item", "comp", "asks"))
        role = g.column("role").to_numpy()
        self.asking, self.there = np.flatnonzero(role == 0), np.flatnonzero(role == 1)

    def part(self, a: int, b: int) -> _Block:
        """The rows from a to b; they keep their numbers."""
        own = copy(self)
        own.asking, own.there = (x[slice(*np.searchsorted(x, (a, b)))] for x in (self.asking, self.there))
        return own

    def apart(self, one: int) -> np.ndarray:
        """Whether each member that answers is in another component; where both ask, the pair is compared once."""
        others = self.there
        return (self.comp[others] != self.comp[one]) & (~self.asks[others] | (self.item[one] < self.item[others]))


def _flagged(members: DataFrame, total: int, signs: DataFrame, limit: int) -> DataFrame:
    """key, item, other, far: the members of spanning buckets that have a partner within the sketches' limit, in the first band that the
    two share; for those that ask, also the nearest partner and how far it is."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for g in grouped(batches, ["key", "qb", "db"]):
            block, key = _Block(g), g.column("key")[0].as_py()
            keys, sketch = (g.column(c).flatten().to_numpy().reshape(g.num_rows, -1) for c in ("keys", "sketch"))
            # of signed numbers, bitwise_count counts the absolute value's bits
            sketch = sketch.view(np.uint64)
            hit, nearest = np.zeros(g.num_rows, bool), []
            for q in block.asking:
                far = np.bitwise_count(sketch[block.there] ^ sketch[q]).sum(1)
                at = block.there[np.flatnonzero((far <= limit) & block.apart(q))]
                if len(at):
                    first = (keys[at] == keys[q]).argmax(axis=1)
                    at = at[keys[q][first] == key]
                    hit[at] = True
                    if len(at):
                        off = np.bitwise_count(sketch[at] ^ sketch[q]).sum(1)
                        nearest.append((block.item[q], block.item[at[off.argmin()]], off.min()))
            rows = [(key, *map(int, x)) for x in nearest] + [(key, int(i), None, None) for i in np.unique(block.item[hit])]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.int64()) for i in range(4)], names=["key", "item", "other", "far"])

    rows = _spanning(members, total, BLOCK).join(signs.select("item", "keys", "sketch"), "item")
    return _blocked(rows, ["keys", "sketch"]).mapInArrow(released(kernel), "key long, item long, other long, far long").distinct()


class _Trees(dict):
    """Union-find over numbers."""

    def find(self, n: int) -> int:
        while self.setdefault(n, n) != n:
            n = self[n]
        return n

    def join(self, a: int, b: int) -> bool:
        """Whether the two were apart."""
        a, b = self.find(a), self.find(b)
        self[max(a, b)] = min(a, b)
        return a != b


class _Lists:
    """Inverted lists of sets of sorted numbers: each value with the numbers of the sets that hold it."""

    def __init__(self, sets: list[np.ndarray]):
        flat = np.concatenate(sets)
        order = np.argsort(flat)
        flat, self.owner = flat[order], np.repeat(np.arange(len(sets)), [len(s) for s in sets])[order]
        self.first = np.flatnonzero(np.concatenate([[True], flat[1:] != flat[:-1]]))
        self.value, self.count, self.n = flat[self.first], np.diff(np.append(self.first, len(flat))), len(sets)

    def shared(self, own: np.ndarray) -> np.ndarray:
        """How many values each set shares with ``own``."""
        at = np.minimum(np.searchsorted(self.value, own), len(self.value) - 1)
        at = at[self.value[at] == own]
        n = self.count[at]
        lists = np.repeat(self.first[at] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        return np.bincount(self.owner[lists], minlength=self.n)


class _Row:
    """The same sets one after the other, for few questions."""

    def __init__(self, sets: list[np.ndarray]):
        self.flat, self.ends = np.concatenate(sets), np.cumsum([0, *map(len, sets)])

    def shared(self, own: np.ndarray) -> np.ndarray:
        at = np.searchsorted(own, self.flat)
        at[at == len(own)] = 0
        hits = np.concatenate([[0], np.cumsum(own[at] == self.flat)])
        return np.diff(hits[self.ends])


#: Members that ask in a block from which on its shingles are sorted into lists.
MANY = 16


def block_links(block: _Block, sets: Callable[[int], np.ndarray], percent: int) -> list[tuple[int, int]]:
    """The links of a block that join what was apart, by the exact size of every intersection."""
    held = [sets(i) for i in block.there]
    size, trees, out = np.array([len(s) for s in held], np.int64), _Trees(), []
    if not size.sum():
        return out
    lists = (_Lists if len(block.asking) >= MANY else _Row)(held)
    for q in block.asking:
        open_, own = block.apart(q), sets(q)
        if not open_.any() or not len(own):
            continue
        both = lists.shared(own)
        for d in np.flatnonzero(open_ & (both > 0) & (100 * both >= percent * (len(own) + size - both))):
            other = block.there[d]
            if trees.join(int(block.comp[q]), int(block.comp[other])):
                out.append((int(block.item[q]), int(block.item[other])))
    return out


def _compared(rows: DataFrame, by: list[str], content: Callable[[str], np.ndarray], percent: int) -> DataFrame:
    """rows: by (sorted: a block), role (0 asks, 1 answers), item, comp, asks, body. a, b: links between components, found block by block."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for g in whole_runs(batches, by):
            whole, bodies, kept, out = _Block(g), g.column("body"), {}, []

            def sets(i: int, kept: dict = kept, item: np.ndarray = whole.item, bodies: pa.Array = bodies) -> np.ndarray:
                if item[i] not in kept:
                    kept[item[i]] = content(bodies[int(i)].as_py())
                return kept[item[i]]

            cuts = [0, *(np.flatnonzero(changes(g, by)) + 1), g.num_rows]
            for a, b in zip(cuts, cuts[1:]):
                out += block_links(whole.part(a, b), sets, percent)
                # a worker holds the sets of one block at a time
                kept.clear()
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in out], pa.int64()) for i in (0, 1)], names=["a", "b"])

    return rows.mapInArrow(released(kernel), "a long, b long")


def _across(members: DataFrame, total: int, bodies: DataFrame, content: Callable[[str], np.ndarray], percent: int) -> DataFrame:
    """a, b: links between the components of buckets that span several."""
    rows = _spanning(members, total, SET_BLOCK, SET_BYTES).join(bodies.select("item", "body"), "item")
    return _compared(_blocked(rows, ["body"]), ["key", "qb", "db"], content, percent)


def changes(batch: pa.RecordBatch, by: list[str]) -> np.ndarray:
    """Whether each row but the first differs from the one before in ``by``."""
    out = np.zeros(max(0, batch.num_rows - 1), bool)
    for c in by:
        v = batch.column(c).to_numpy(zero_copy_only=False)
        out |= v[1:] != v[:-1]
    return out


def whole_runs(batches: Iterator[pa.RecordBatch], by: list[str]) -> Iterator[pa.RecordBatch]:
    """The same rows in batches that no run of equal ``by`` crosses; only a run that meets a batch's end is copied."""
    whole = lambda parts: pa.Table.from_batches(parts).combine_chunks().to_batches()[0]
    tail: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        if tail:
            more = all(tail[-1].column(c)[-1].as_py() == batch.column(c)[0].as_py() for c in by)
            ends = np.flatnonzero(changes(batch, by))
            head = 0 if not more else int(ends[0]) + 1 if len(ends) else batch.num_rows
            if head:
                tail.append(batch.slice(0, head))
            if head == batch.num_rows:
                continue
            yield whole(tail)
            batch = batch.slice(head)
        ends = np.flatnonzero(changes(batch, by))
        cut = int(ends[-1]) + 1 if len(ends) else 0
        if cut:
            yield batch.slice(0, cut)
        tail = [batch.slice(cut)]
    if tail:
        yield whole(tail)


def sliced(batch: pa.RecordBatch, by: list[str]) -> Iterator[pa.RecordBatch]:
    """Parts of a batch in which the columns ``by`` do not change."""
    if not batch.num_rows:
        return
    cuts = [0, *(np.flatnonzero(changes(batch, by)) + 1), batch.num_rows]
    for a, b in zip(cuts, cuts[1:]):
        yield batch.slice(a, b - a)


def grouped(batches: Iterator[pa.RecordBatch], by: list[str]) -> Iterator[pa.RecordBatch]:
    """One batch per run of equal ``by``, across the incoming batches."""
    held: list[pa.RecordBatch] = []
    key = None
    for batch in batches:
        for part in sliced(batch, by):
            own = tuple(part.column(c)[0].as_py() for c in by)
            if own != key and held:
                yield from pa.Table.from_batches(held).combine_chunks().to_batches()
                held = []
            key = own
            held.append(part)
    if held:
        yield from pa.Table.from_batches(held).combine_chunks().to_batches()


def linked(found: Candidates, fetch: Callable[[DataFrame], DataFrame], content: Callable[[str], np.ndarray], percent: int, tag: str, signs: DataFrame | None = None, limit: int = 0) -> DataFrame:
    """node, comp of every item with a confirmed link.

    fetch gives the bodies (item, body) of a table of items. content: body to its set, sorted numbers. signs: item, keys,
    sketch; with them, only pairs whose sketches differ in ``limit`` bits or fewer are compared on full sets.
    """
    pairs = found.pairs
    wanted = stage(pairs.select(F.col("a").alias("item")).union(pairs.select("b")).distinct(), f"{tag}-wanted")
    bodies = stage(fetch(wanted), f"{tag}-bodies")
    if bodies.count() > wanted.count():
        # rows that repeat an id and its text
        old, bodies = bodies, stage(bodies.dropDuplicates(["item"]), f"{tag}-bodies")
        unstage(old)
    unstage(wanted)
    if signs is not None:
        of = lambda c, s: signs.select(F.col("item").alias(c), F.col("sketch").alias(s))
        near = pairs.join(of("b", "sb"), "b").join(of("a", "sa"), "a")
        pairs = stage(near.filter(differing(F.col("sa"), F.col("sb")) <= limit).select("a", "b", "n"), f"{tag}-tested")
    edges = stage(_confirmed(pairs, bodies, content, percent), f"{tag}-links")
    unstage(found.pairs, pairs)
    comp = stage(components(edges, tag), f"{tag}-components")
    unstage(edges)

    sizes = bodies.select("item", F.length("body").cast("long").alias("size"))
    named = stage(sizes.join(comp.withColumnRenamed("node", "item"), "item", "left").select("item", "size", F.coalesce("comp", "item").alias("comp")), f"{tag}-named")
    members = stage(found.shared.join(named, "item").select("key", "item", "comp", "size"), f"{tag}-members")
    total, whole = members.count(), members
    unstage(named, *found.staged)
    if signs is not None:
        some = stage(_flagged(members, total, signs, limit), f"{tag}-flagged")
        # each member's nearest partner first: of a large group, nearly all join its main component so, for a row each
        nearest = some.filter("other is not null").groupBy("item").agg(F.min(F.struct("far", "other")).alias("m"))
        nearest = stage(nearest.select(F.col("m.other").alias("a"), F.col("item").alias("b"), F.lit(CHUNK * CHUNK).cast("long").alias("n")), f"{tag}-nearest")
        links = stage(_confirmed(nearest, bodies, content, percent), f"{tag}-links")
        old, comp = comp, stage(components(comp.select(F.col("node").alias("a"), F.col("comp").alias("b")).union(links), tag), f"{tag}-components")
        named = sizes.join(comp.withColumnRenamed("node", "item"), "item", "left").select("item", "size", F.coalesce("comp", "item").alias("comp"))
        members = stage(some.select("key", "item").distinct().join(named, "item").select("key", "item", "comp", "size"), f"{tag}-members")
        unstage(old, links, nearest, some)
    links = stage(_across(members, total, bodies, content, percent), f"{tag}-across")
    unstage(bodies, whole, members)
    if not links.limit(1).count():
        unstage(links)
        return comp
    new = stage(components(comp.select(F.col("node").alias("a"), F.col("comp").alias("b")).union(links), tag), f"{tag}-components")
    unstage(comp, links)
    return new
