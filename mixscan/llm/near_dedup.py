"""Near-duplicate documents by MinHash with odd sketches.

A document's set holds the hashes of its distinct word shingles. MinHash samples give band keys for candidates and,
folded into a parity bitmap, an odd sketch: the population count of two sketches' XOR estimates high similarities
closely, so few candidates that are not similar reach the confirmation on full sets. Forty bands of five samples
miss a pair of similarity 0.8 with a probability of about 1e-7.

Defined results: null and empty texts and texts without words have an empty set and link with nothing; fewer words
than a shingle form one shingle; equal sets are one item, whatever their number; a null id never is a component's
id unless all of its ids are null, and then all its rows stay; repeated rows get
equal results; an empty table gives no rows; other columns are ignored, or pass through whatever their names.
64-bit hashes stand for shingles and sets: two of n different sets share one with a probability of n * n / 2 ** 65.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mixscan.llm import clusters, sketches
from mixscan.llm.common import address, released, stage, text_of, unstage, whole_row

BANDS, ROWS, BITS = 40, 5, 1024
#: Bands that are exchanged together.
WAVE = 20
WAVES = [f"keys{i}" for i in range(BANDS // WAVE)]


def shingle_set(text: str, words_each: int) -> np.ndarray:
    """Sorted 64-bit hashes of the distinct shingles. bytes.lower() folds A-Z only, bytes.split() splits at the six ASCII white spaces."""
    import xxhash

    words = text.encode().lower().split()
    if not words:
        return np.empty(0, np.uint64)
    each = min(words_each, len(words))
    h = np.array([xxhash.xxh3_64_intdigest(w) for w in words], np.uint64)
    acc = np.full(len(h) - each + 1, each, np.uint64)
    for i in range(each):
        acc = sketches.mixed(acc * sketches._B + h[i : len(h) - each + 1 + i])
    return sketches.distinct(acc)


def signed(docs: DataFrame, words_each: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, h (hash of the text), n_shingles, item (hash of the set, null if empty), band keys, sketch."""
    names = ["id", "h", "n_shingles", "item", *WAVES, "sketch"]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        factors = sketches.multipliers(BANDS * ROWS)
        for whole in batches:
            for at in range(0, whole.num_rows, 1024):
                part = whole.slice(at, 1024)
                n, items, rows = [], [], []
                for t in part.column(2):
                    s = shingle_set(t.as_py(), words_each)
                    n.append(len(s))
                    items.append(np.uint64(xxhash.xxh3_64_intdigest(s.tobytes())).view(np.int64) if len(s) else None)
                    rows.append(sketches.signature((s >> np.uint64(32)).astype(np.uint32), factors))
                sig = np.array(rows)
                keys, odd = sketches.band_keys(sig, ROWS), sketches.odd_sketches(sig, BITS)
                flat = lambda m: pa.ListArray.from_arrays(pa.array(np.arange(len(m) + 1, dtype=np.int32) * m.shape[1]), pa.array(m.ravel()))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(n, pa.int64()), pa.array(items, pa.int64()), *(flat(keys[:, w * WAVE : (w + 1) * WAVE]) for w in range(len(WAVES))), flat(odd)], names=names)

    text = text_of(text_col)
    narrow = docs.select(F.col(id_col).cast("long").alias("id"), F.xxhash64(text).alias("h"), text.alias("text"))
    bands = ", ".join(f"{w} array<long>" for w in WAVES)
    return narrow.mapInArrow(released(kernel), f"id long, h long, n_shingles long, item long, {bands}, sketch array<long>")


def near_groups(docs: DataFrame, words_each: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, h (hash of the text), n_shingles, component_id (smallest id reachable), kept: a row per row of ``docs``."""
    rows = stage(signed(docs, words_each, id_col, text_col).withColumn("loc", F.struct("id", "h")), "near-signed", random=True)
    own = rows.filter("item is not null")
    copies = stage(own.groupBy("item").agg(F.min("loc").alias("loc"), F.min("id").alias("low"), F.count("*").alias("n")), "near-copies")
    reps = stage(own.select("item", "loc", *WAVES, "sketch").join(copies.select("item", "loc"), ["item", "loc"], "left_semi").drop("loc"), "near-items", random=True)
    if reps.count() > copies.count():
        # where id and text repeat, rows are equal
        old, reps = reps, stage(reps.dropDuplicates(["item"]), "near-items")
        unstage(old)
    places = stage(rows.select("loc", "n_shingles", "item"), "near-places")
    unstage(rows)
    found = clusters.candidates(reps, WAVES, "near")

    def fetch(wanted: DataFrame) -> DataFrame:
        asked = copies.select("item", "loc").join(wanted, "item", "left_semi")
        small = wanted.count() <= clusters.BROADCAST_ITEMS
        texts = docs.select(address(id_col, text_col).alias("loc"), text_of(text_col).alias("body"))
        return texts.join(F.broadcast(asked) if small else asked, "loc").select("item", "body")

    signs = reps.select("item", F.concat(*WAVES).alias("keys"), "sketch")
    comp = clusters.linked(found, fetch, lambda text: shingle_set(text, words_each), percent, "near", signs, clusters.sketch_limit(percent / 100, BANDS * ROWS, BITS))
    unstage(reps)
    named = stage(copies.join(comp.withColumnRenamed("node", "item"), "item", "left").select("item", "n", "low", "comp"), "near-named")
    unstage(copies, comp)
    least = named.filter("comp is not null").groupBy("comp").agg(F.min("low").alias("least"), F.count("*").alias("n"))
    joined = clusters.join_counted(named.filter("comp is not null").select("item", F.col("n").alias("rows"), "comp"), least, "comp", named.count(), "inner")
    alone = named.filter("comp is null").select("item", "n", F.col("low").alias("least"))
    table = stage(joined.select("item", F.col("rows").alias("n"), "least").unionByName(alone), "near-least")
    unstage(named)
    met = clusters.join_counted(places, table, "item", places.count())
    component = F.when(F.col("item").isNull(), F.col("loc.id")).otherwise(F.col("least"))
    out = met.select("loc.id", "loc.h", "n_shingles", component.alias("component_id"))
    return out.withColumn("kept", F.col("id").eqNullSafe(F.col("component_id"))).withColumnRenamed("id", id_col)


def group_digests(docs: DataFrame) -> DataFrame:
    return near_groups(docs, words_each=4).select("doc_id", "n_shingles", "component_id", "kept")


def keep_one_of_each(docs: DataFrame, words_each: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay: of each group those with the smallest id."""
    groups = near_groups(docs, words_each, percent, id_col, text_col)
    gone = stage(groups.filter("not kept").select(F.struct(F.col(id_col).alias("id"), "h").alias("at")).distinct(), "near-gone")
    small = gone.count() <= clusters.BROADCAST_ITEMS
    rows = docs.select(whole_row(docs), address(id_col, text_col).alias("at"))
    return rows.join(F.broadcast(gone) if small else gone, "at", "left_anti").select("row.*")
