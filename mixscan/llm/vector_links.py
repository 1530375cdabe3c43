"""Near-duplicate vectors by NN-descent.

Equal vectors are one item with a count. Random hyperplane codes, sorted and cut into chunks, give each item a first
list of near neighbours; rounds of NN-descent then compare the neighbours (forward and reverse) of each item with one
another. A list full of links is saturated: its item may have more. The links found make components. A link that no
list holds joins two saturated items, so the saturated members of different components are compared as well, in
pieces whose centres are near enough for a link (a bound, not a guess), and linked components become one. Components
with a saturated member are then enlarged piece by piece: of two pieces whose centres and radii show that all their
vectors link, or none, only counts are taken, and the others are compared; pairs are never written out. An audit
compares one item in a hundred (AUDIT_MOST at most) with all others; below RECALL the search goes on with further
codes, and fails if they do not suffice.

Defined results: null, zero and non-finite vectors and vectors with nulls have no links; vectors of different
lengths never link; equal vectors link with each other; a null id is a component's id only if all its ids are null;
an empty table gives no rows; other columns, labels among them, are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mixscan.llm import clusters
from mixscan.llm.common import stage, unstage

COSINE = 0.9
#: Neighbours below it are not worth following.
FLOOR = 0.6
LIST = 16
TABLES, CODE_BITS, CHUNK_ROWS = 16, 24, 256
#: Tables of codes, or copies of the vectors, that one exchange holds.
WAVE = 2
ROUNDS = 3
AUDIT_EVERY, AUDIT_MOST, RECALL, EXTENSIONS = 100, 4096, 0.999, 6
BLOCK = 1024


def _unit(m: np.ndarray) -> np.ndarray:
    return m / np.sqrt((m * m).sum(axis=1))[:, None]


def _matrix(column: pa.ListArray) -> np.ndarray:
    """Unit rows in double precision; all of one length."""
    return _unit(column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), -1))


PAIRS = "item long, other long, sim double"


def _pairs(a: list, b: list, s: list) -> pa.RecordBatch:
    cat = lambda x, t: np.concatenate(x) if x else np.empty(0, t)
    return pa.RecordBatch.from_arrays([pa.array(cat(a, np.int64), pa.int64()), pa.array(cat(b, np.int64), pa.int64()), pa.array(cat(s, float), pa.float64())], names=["item", "other", "sim"])


def _nearest(sims: np.ndarray, items: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each row its ``most`` best columns of at least FLOOR, without itself."""
    np.fill_diagonal(sims, -2)
    k = min(most, len(items) - 1)
    if k < 1:
        return np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0)
    best = np.argpartition(-sims, k - 1, axis=1)[:, :k]
    value = np.take_along_axis(sims, best, axis=1)
    r, c = np.nonzero(value >= FLOOR)
    return items[r], items[best[r, c]], value[r, c]


def coded(items: DataFrame, tables: range) -> DataFrame:
    """dims, tab, code, item, vec: a code of hyperplane signs per item and table."""
    first, n = tables.start, len(tables)
    kind = dict(items.dtypes)["vec"]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weight = 1 << np.arange(CODE_BITS, dtype=np.int64)
        for batch in batches:
            for part in clusters.sliced(batch, ["dims"]):
                m = _matrix(part.column("vec"))
                for t in range(first, first + n):
                    planes = np.random.default_rng([7, t, m.shape[1]]).standard_normal((m.shape[1], CODE_BITS))
                    code = (m @ planes > 0) @ weight
                    yield pa.RecordBatch.from_arrays([part.column("dims"), pa.array(np.full(len(m), t, np.int32)), pa.array(code), part.column("item"), part.column("vec")], names=["dims", "tab", "code", "item", "vec"])

    return items.select("dims", "item", "vec").mapInArrow(kernel, f"dims int, tab int, code long, item long, vec {kind}")


def first_lists(items: DataFrame, tables: range) -> DataFrame:
    order = ["dims", "tab", "code", "item"]
    rows = coded(items, tables).repartitionByRange(*order).sortWithinPartitions(*order)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b, s = [], [], []
            for run in clusters.sliced(batch, ["dims", "tab"]):
                for at in range(0, run.num_rows, CHUNK_ROWS):
                    part = run.slice(at, CHUNK_ROWS)
                    m = _matrix(part.column("vec"))
                    for held, new in zip((a, b, s), _nearest(m @ m.T, part.column("item").to_numpy(), LIST)):
                        held.append(new)
            yield _pairs(a, b, s)

    return rows.mapInArrow(kernel, PAIRS)


def best_lists(pairs: DataFrame, most: int = LIST) -> DataFrame:
    once = pairs.groupBy("item", "other").agg(F.max("sim").alias("sim"))
    by = Window.partitionBy("item").orderBy(F.col("sim").desc(), "other")
    return once.withColumn("place", F.row_number().over(by)).filter(F.col("place") <= most).drop("place")


def started(items: DataFrame, tables: range, lists: DataFrame | None) -> DataFrame:
    """First lists from codes, WAVE tables at a time, so that no exchange holds more than WAVE copies of the vectors."""
    for at in range(tables.start, tables.stop, WAVE):
        found = first_lists(items, range(at, min(at + WAVE, tables.stop)))
        old, lists = lists, stage(best_lists(found if lists is None else lists.union(found)), "vectors-lists")
        if old is not None:
            unstage(old)
    return lists


def descended(lists: DataFrame, items: DataFrame, total: int) -> DataFrame:
    """One round: the neighbours of each item, both ways, compared with one another; items in as many slices as keep an exchange at some WAVE copies of the vectors."""
    around = stage(best_lists(lists.union(lists.select("other", "item", "sim")), 2 * LIST).select("item", "other"), "vectors-around")
    vectors = items.select(F.col("item").alias("other"), "dims", "vec")
    slices = max(1, -(-around.count() // (WAVE * max(1, total))))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b, s = [], [], []
        for group in clusters.grouped(batches, ["item"]):
            if group.num_rows > 1:
                m = _matrix(group.column("vec"))
                for held, new in zip((a, b, s), _nearest(m @ m.T, group.column("other").to_numpy(), LIST)):
                    held.append(new)
            if len(a) >= 500:
                yield _pairs(a, b, s)
                a, b, s = [], [], []
        yield _pairs(a, b, s)

    found = []
    for k in range(slices):
        own = around.filter(F.pmod(F.xxhash64("item", F.lit(5)), F.lit(slices)) == k)
        rows = own.join(vectors, "other").select("item", "other", "dims", "vec").repartition("item").sortWithinPartitions("item")
        found.append(stage(rows.mapInArrow(kernel, PAIRS).groupBy("item", "other").agg(F.max("sim").alias("sim")), "vectors-met"))
    out = stage(best_lists(reduce(DataFrame.union, [lists, *found])), "vectors-lists")
    unstage(around, *found)
    return out


def scanned(members: DataFrame) -> DataFrame:
    """members: comp, item, dims, n, vec of whole components. item, others: the vectors that link with it inside its component.

    Members are cut into pieces with a centre and a radius. Of two pieces that lie closely enough, all pairs link and
    are counted without being looked at; of two that lie too far apart none does; only the rest is compared, each two
    pieces once. Pairs of vectors are never written out.
    """
    parts = members.groupBy("comp").agg(F.ceil(F.count("*") / F.lit(BLOCK)).cast("int").alias("parts"))
    cut = members.join(parts, "comp").withColumn("piece", F.xxhash64("comp", F.pmod(F.xxhash64("item"), F.col("parts")))).drop("parts")
    cut = stage(cut, "vectors-cut")
    found = stage(pieces(cut), "vectors-pieces")
    pairs = stage(near_pieces(found, "comp"), "vectors-near")
    weights = found.select(F.col("piece").alias("q"), "weight")
    both = pairs.filter("sure").select("p", "q").union(pairs.filter("sure and p <> q").select("q", "p"))
    whole = both.join(weights, "q").groupBy(F.col("p").alias("piece")).agg(F.sum("weight").alias("whole"), F.max(F.col("p") == F.col("q")).alias("own"))
    sure = cut.select("item", "n", "piece").join(whole, "piece").select("item", (F.col("whole") - F.when(F.col("own"), F.col("n")).otherwise(F.lit(0))).alias("others"))
    open_ = pairs.filter("not sure").select("p", "q")
    asks = open_.join(cut, open_["p"] == cut["piece"]).select("p", "q", F.lit(0).alias("role"), "item", "n", "vec")
    data = open_.filter("p <> q").join(cut, F.col("q") == cut["piece"]).select("p", "q", F.lit(1).alias("role"), "item", "n", "vec")
    rows = asks.union(data).repartition("p", "q").sortWithinPartitions("p", "q")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for g in clusters.grouped(batches, ["p", "q"]):
            role, item, n = (g.column(c).to_numpy() for c in ("role", "item", "n"))
            m = _matrix(g.column("vec"))
            q, d = np.flatnonzero(role == 0), np.flatnonzero(role == 1)
            if not len(d):
                near = m @ m.T >= COSINE
                np.fill_diagonal(near, False)
                yield pa.RecordBatch.from_arrays([pa.array(item), pa.array(near @ n)], names=["item", "others"])
            else:
                near = m[q] @ m[d].T >= COSINE
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([item[q], item[d]])), pa.array(np.concatenate([near @ n[d], n[q] @ near]))], names=["item", "others"])

    out = stage(sure.union(rows.mapInArrow(kernel, "item long, others long")).groupBy("item").agg(F.sum("others").alias("others")), "vectors-scanned")
    unstage(cut, found, pairs)
    return out


def pieces(members: DataFrame) -> DataFrame:
    """members: comp, item, dims, n, vec, piece. piece, comp, dims, weight (vectors), centre, radius: the mean direction of a piece and its widest angle to it."""
    rows = members.select("piece", "comp", "dims", "n", "vec").repartition("piece").sortWithinPartitions("piece")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for g in clusters.grouped(batches, ["piece"]):
            m = _matrix(g.column("vec"))
            mean = m.sum(axis=0)
            size = np.sqrt(mean @ mean)
            centre = mean / size if size > 1e-9 else m[0]
            radius = float(np.arccos(np.clip(m @ centre, -1, 1)).max())
            weight = int(g.column("n").to_numpy().sum())
            yield pa.RecordBatch.from_arrays([*(g.column(c).slice(0, 1) for c in ("piece", "comp", "dims")), pa.array([weight]), pa.array([centre.tolist()], pa.list_(pa.float64())), pa.array([radius])], names=["piece", "comp", "dims", "weight", "centre", "radius"])

    return rows.mapInArrow(kernel, "piece long, comp long, dims int, weight long, centre array<double>, radius double")


#: What rounding may add to an angle.
SLACK = 1e-6


def near_pieces(found: DataFrame, within: str = "dims") -> DataFrame:
    """p, q, sure: pieces that can hold a link, by their centres and radii, and whether all of their vectors link.

    within "dims": pieces of different components; within "comp": pieces of the same one, a piece with itself included.
    """
    sizes = found.groupBy(within).agg(F.ceil(F.count("*") / F.lit(BLOCK)).cast("int").alias("parts"))
    cut = found.join(sizes, within).withColumn("own", F.pmod(F.xxhash64("piece"), F.col("parts")).cast("int"))
    held = ["piece", "comp", "centre", "radius"]
    asks = cut.select(F.col(within).alias("of"), F.col("own").alias("qb"), F.explode(F.sequence(F.col("own"), F.col("parts") - 1)).alias("db"), F.lit(0).alias("role"), *held)
    data = cut.select(F.col(within).alias("of"), F.explode(F.sequence(F.lit(0), F.col("own"))).alias("qb"), F.col("own").alias("db"), F.lit(1).alias("role"), *held)
    group = ["of", "qb", "db"]
    rows = asks.union(data).repartition(*group).sortWithinPartitions(*group)
    same = within == "comp"

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for g in clusters.grouped(batches, group):
            role, piece, comp, radius = (g.column(c).to_numpy() for c in ("role", "piece", "comp", "radius"))
            m = _matrix(g.column("centre"))
            q, d = np.flatnonzero(role == 0), np.flatnonzero(role == 1)
            between, reach = np.arccos(np.clip(m[q] @ m[d].T, -1, 1)), radius[q][:, None] + radius[d][None, :]
            near = between - reach <= np.arccos(COSINE) + SLACK
            sure = between + reach <= np.arccos(COSINE) - SLACK
            if not same:
                near &= comp[q][:, None] != comp[d][None, :]
            if g.column("qb")[0].as_py() == g.column("db")[0].as_py():
                near &= piece[q][:, None] <= piece[d][None, :] if same else piece[q][:, None] < piece[d][None, :]
            x, y = np.nonzero(near)
            yield pa.RecordBatch.from_arrays([pa.array(piece[q[x]]), pa.array(piece[d[y]]), pa.array(sure[x, y])], names=["p", "q", "sure"])

    return rows.mapInArrow(kernel, "p long, q long, sure boolean")


def bridges(comp: DataFrame, saturated: DataFrame, items: DataFrame) -> DataFrame:
    """a, b: components between which saturated items link, one row for each two pieces that do."""
    full = comp.join(saturated.select(F.col("item").alias("node")), "node", "left_semi")
    parts = full.groupBy("comp").agg(F.ceil(F.count("*") / F.lit(BLOCK)).cast("int").alias("parts"))
    cut = full.join(parts, "comp").select(F.col("node").alias("item"), "comp", F.xxhash64("comp", F.pmod(F.xxhash64("node"), F.col("parts"))).alias("piece"))
    members = stage(cut.join(items.select("item", "dims", "n", "vec"), "item"), "vectors-members")
    pairs = stage(near_pieces(stage(pieces(members), "vectors-pieces")), "vectors-near")
    asks = pairs.join(members, pairs["p"] == members["piece"]).select("p", "q", F.lit(0).alias("role"), "comp", "vec")
    data = pairs.join(members, pairs["q"] == members["piece"]).select("p", "q", F.lit(1).alias("role"), "comp", "vec")
    rows = asks.union(data).repartition("p", "q").sortWithinPartitions("p", "q")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b = [], []
        for g in clusters.grouped(batches, ["p", "q"]):
            role, own = g.column("role").to_numpy(), g.column("comp").to_numpy()
            m = _matrix(g.column("vec"))
            if (m[role == 0] @ m[role == 1].T >= COSINE).any():
                a.append(own[role == 0][0])
                b.append(own[role == 1][0])
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return rows.mapInArrow(kernel, "a long, b long")


def bridged(comp: DataFrame, saturated: DataFrame, items: DataFrame) -> DataFrame:
    """``comp`` with the components that saturated items link made one."""
    met = clusters.components(bridges(comp, saturated, items), "vectors-bridges").select(F.col("node").alias("comp"), F.col("comp").alias("top"))
    return comp.join(met, "comp", "left").select("node", F.coalesce("top", "comp").alias("comp"))


def audited(items: DataFrame, degrees: DataFrame, total: int) -> float:
    """Share of the sample's true links (by comparison with all items) that ``degrees`` (item, others) has.

    The sample is one item in AUDIT_EVERY, or the AUDIT_MOST of the smallest hashes if these are fewer.
    """
    every = F.pmod(F.xxhash64("item", F.lit(3)), F.lit(AUDIT_EVERY)) == 0
    # so few rows that one in AUDIT_EVERY may be none: all are compared
    asked = items if total <= AUDIT_EVERY * 10 else items.filter(every)
    asked = asked.orderBy(F.xxhash64("item", F.lit(4)), "item").limit(AUDIT_MOST)
    asked = asked.select("item", "dims", "vec").collect()
    questions = {d: (np.array([r["item"] for r in asked if r["dims"] == d]), _unit(np.array([list(r["vec"]) for r in asked if r["dims"] == d], np.float64))) for d in {r["dims"] for r in asked}}

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, int] = {}
        for batch in batches:
            for part in clusters.sliced(batch, ["dims"]):
                ids, q = questions.get(part.column("dims")[0].as_py(), (None, None))
                if ids is None:
                    continue
                near = (q @ _matrix(part.column("vec")).T >= COSINE) & (ids[:, None] != part.column("item").to_numpy()[None, :])
                for i, k in zip(ids.tolist(), (near @ part.column("n").to_numpy()).tolist()):
                    total[i] = total.get(i, 0) + k
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int64()), pa.array(list(total.values()), pa.int64())], names=["item", "truth"])

    truth = items.select("dims", "item", "n", "vec").mapInArrow(kernel, "item long, truth long").groupBy("item").agg(F.sum("truth").alias("truth"))
    row = truth.join(degrees, "item", "left").agg(F.sum("truth").alias("all"), F.sum(F.least("truth", F.coalesce("others", F.lit(0)))).alias("found")).first()
    return 1.0 if not row["all"] else row["found"] / row["all"]


def search(items: DataFrame) -> tuple[DataFrame, DataFrame, float]:
    """items (staged): item, dims, n, vec. Degrees (item, others), components (node, comp) and the audited recall, which reaches RECALL."""
    lists, recall, total = None, 0.0, items.count()
    for step in range(EXTENSIONS):
        lists = started(items, range(step * TABLES, (step + 1) * TABLES), lists)
        for _ in range(ROUNDS):
            old, lists = lists, descended(lists, items, total)
            saturated = lists.groupBy("item").agg(F.count("*").alias("k"), F.min("sim").alias("least")).filter((F.col("k") >= LIST) & (F.col("least") >= COSINE)).select("item")
            moved = lists.join(old, ["item", "other"], "left_anti").join(saturated, "item", "left_anti").count()
            unstage(old)
            if not moved:
                break
        links = lists.filter(F.col("sim") >= COSINE)
        comp = stage(clusters.components(links.select(F.col("item").alias("a"), F.col("other").alias("b")), "vectors"), "vectors-components")
        saturated = stage(saturated, "vectors-saturated")
        comp = stage(bridged(comp, saturated, items), "vectors-components")
        full = stage(saturated.join(comp, saturated["item"] == comp["node"]).select("comp").distinct(), "vectors-full")
        members = comp.join(full, "comp", "left_semi").join(items.select(F.col("item").alias("node"), "item", "dims", "n", "vec"), "node").drop("node")
        ready = comp.join(full, "comp", "left_anti").select(F.col("node").alias("item"))
        both = links.select("item", "other").union(links.select("other", "item")).distinct().join(ready, "item", "left_semi")
        listed = both.join(items.select(F.col("item").alias("other"), "n"), "other").groupBy("item").agg(F.sum("n").alias("others"))
        degrees = stage(scanned(members).union(listed), "vectors-degrees")
        recall = audited(items, degrees, total)
        if recall >= RECALL:
            unstage(lists, saturated, full)
            return degrees, comp, recall
    raise RuntimeError(f"the audited recall of links is {recall:.4f}, below {RECALL}: raise TABLES or EXTENSIONS")


def linked_vectors(rows: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """id, n_links, component_id, kept of every row."""
    v = F.col(vec_col)
    good = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))) & F.exists(v, lambda x: x != 0)
    # 0.0 + x turns a negative zero into zero, so equal vectors have equal hashes
    vec = F.transform(v, lambda x: x + F.lit(0.0).cast(dict(rows.dtypes)[vec_col][6:-1]))
    named = rows.select(F.col(id_col).cast("long").alias("id"), F.when(F.coalesce(good, F.lit(False)), vec).alias("vec"))
    base = stage(named.withColumn("item", F.when(F.col("vec").isNotNull(), F.xxhash64("vec"))), "vectors-rows")
    total = base.count()
    copies = base.filter("item is not null").groupBy("item").agg(F.count("*").alias("n"), F.min("id").alias("low"), F.first("vec").alias("vec"))
    items = stage(copies.withColumn("dims", F.size("vec")), "vectors-items")
    degrees, comp, _ = search(items)
    named = items.select("item", "n", "low").join(comp.withColumnRenamed("node", "item"), "item", "left").join(degrees, "item", "left")
    least = named.filter("comp is not null").groupBy("comp").agg(F.min("low").alias("least"))
    table = named.join(least, "comp", "left").select("item", "n", F.coalesce("least", "low").alias("least"), (F.col("n") - 1 + F.coalesce("others", F.lit(0))).alias("n_links"))
    out = clusters.join_counted(base.select("id", "item"), table, "item", total)
    component = F.when(F.col("item").isNull(), F.col("id")).otherwise(F.col("least"))
    return out.select(F.col("id").alias(id_col), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id")).withColumn("kept", F.col(id_col).eqNullSafe(F.col("component_id")))


ORACLE_SQL = """
WITH RECURSIVE v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
u AS (SELECT vec_id, e, sqrt(list_dot_product(e, e)) AS r FROM v),
l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM u a JOIN u b ON a.vec_id <> b.vec_id AND len(a.e) = len(b.e) WHERE list_dot_product(a.e, b.e) / (a.r * b.r) >= 0.9),
reach AS (SELECT a, b FROM l UNION SELECT reach.a, l.b FROM reach JOIN l ON reach.b = l.a),
c AS (SELECT a AS vec_id, min(b) AS low FROM reach GROUP BY a),
d AS (SELECT a AS vec_id, count(*) AS n FROM l GROUP BY a)
SELECT e.vec_id, CAST(coalesce(d.n, 0) AS BIGINT) AS n_links, least(e.vec_id, coalesce(c.low, e.vec_id)) AS component_id, coalesce(c.low, e.vec_id) >= e.vec_id AS kept
FROM embeddings e LEFT JOIN c ON c.vec_id = e.vec_id LEFT JOIN d ON d.vec_id = e.vec_id
"""
