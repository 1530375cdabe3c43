"""Fuzzy line deduplication: MinHash over character shingles, banding, exact Jaccard, one line of each component stays.

Lines are compared with A-Z lower-cased and outer ASCII white space gone, over their shingles of eight characters
(code points), at a Jaccard similarity of 0.8 or more. Sixteen bands of four samples miss a pair of similarity 0.8
with a probability of 2e-4, one of 0.85 with 1e-5. Of each component the line of the smallest (document id, text
hash, line number) stays.

Defined results: blank lines always stay; null and empty texts have no other lines and become empty; a line shorter
than a shingle is one shingle; rows that repeat id and text count as one document and keep the same lines; a null id
comes before all others; an empty table gives no rows; documents whose lines all go stay, with an empty text; other
columns pass through, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mixscan.llm import clusters, sketches
from mixscan.llm.common import address, partitions, released, stage, text_of, unstage, whole_row

BANDS, ROWS, SHINGLE = 16, 4, 8
#: Bands that are exchanged together.
WAVE = 8
PERCENT = 80
#: A line with more shingles is signed alone.
LONG = 4096
#: Lines that a task remembers, so as to sign a repeated one once.
REMEMBER = 1 << 17


def normal(line: str) -> bytes:
    return line.encode().lower().strip()


def narrow(own: bytes) -> bytes | None:
    """A normalised line with a byte for each character, if all are below 256."""
    if own.isascii():
        return own
    try:
        return own.decode().encode("latin-1")
    except UnicodeEncodeError:
        return None


def windows(data: bytes) -> np.ndarray:
    """All windows of eight bytes as 64-bit numbers; shorter data is padded to one window."""
    data = data.ljust(SHINGLE, b"\0")
    return np.ndarray(len(data) - SHINGLE + 1, "<u8", data, strides=(1,)).copy()


def wide_windows(own: bytes) -> np.ndarray:
    """The same of a line with other characters: windows without any equal those of ``windows``, the others are hashes."""
    codes = np.frombuffer(own.decode().ljust(SHINGLE, "\0").encode("utf-32-le"), np.uint32).astype(np.uint64)
    n = len(codes) - SHINGLE + 1
    packed, hashed, other = np.zeros(n, np.uint64), np.full(n, SHINGLE, np.uint64), np.zeros(n, bool)
    for i in range(SHINGLE):
        c = codes[i : i + n]
        packed |= c << np.uint64(8 * i)
        hashed = sketches.mixed(hashed * sketches._B + c)
        other |= c > 255
    return np.where(other, hashed, packed)


def line_shingles(line: str) -> np.ndarray:
    own = normal(line)
    data = narrow(own)
    return sketches.distinct(wide_windows(own) if data is None else windows(data))


def line_signatures(lines: list[bytes], factors: np.ndarray) -> np.ndarray:
    """MinHash signatures of normalised lines; lines of like length are signed together."""
    sig = np.empty((len(lines), len(factors)), np.uint32)
    small = [narrow(x) for x in lines]
    alone = lambda w: sketches.bin_signatures(sketches.folded(w)[None, :], factors)[0]
    for i, x in enumerate(small):
        if x is None:
            sig[i] = alone(wide_windows(lines[i]))
    order = sorted((i for i, x in enumerate(small) if x is not None), key=lambda i: len(small[i]))
    at = 0
    while at < len(order):
        size = max(1, len(small[order[at]]) - SHINGLE + 1)
        end, cells = at, 0
        while end < len(order) and end - at < 512:
            more = max(1, len(small[order[end]]) - SHINGLE + 1)
            if end > at and (more > LONG or more > size + max(8, size // 8) or more * (end - at + 1) > 1 << 16):
                break
            cells, end = more, end + 1
        chosen = order[at:end]
        if cells > LONG:
            sig[chosen[0]] = alone(windows(small[chosen[0]]))
        else:
            width = cells + SHINGLE - 1
            wide = np.frombuffer(b"".join([small[i].ljust(width, b"\0") for i in chosen]), np.uint8)
            # eight bytes from every byte on: a view in which neighbours overlap
            grid = np.ndarray((len(chosen), cells), "<u8", wide, strides=(width, 1))
            real = np.maximum(1, np.array([len(small[i]) for i in chosen]) - SHINGLE + 1)
            x = sketches.folded(grid)
            sig[chosen] = sketches.bin_signatures(np.where(np.arange(cells)[None, :] < real[:, None], x, x[:, :1]), factors)
        at = end
    return sig


WAVES = [f"packs{i}" for i in range(BANDS // WAVE)]
#: Lines whose keys make a pack.
PACK = 1 << 16


def signed_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """at (id and hash of the text), line, item (hash of the normalised line): the lines that are not blank; their kind is 0.

    Besides, rows with packs (``clusters.packs``) of band keys, one column a wave. A line that a task has signed before has none.
    """
    parts = 2 * partitions(docs.sparkSession)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        factors = sketches.multipliers(BANDS * ROWS, 2)
        types = {"id": pa.int64(), "h": pa.int64(), "line": pa.int32(), "item": pa.int64(), "kind": pa.int32(), "part": pa.int32()} | dict.fromkeys(WAVES, pa.binary())
        filled = lambda n, have: pa.RecordBatch.from_arrays([have.get(c, pa.nulls(n, t)) for c, t in types.items()], names=list(types))

        def packed() -> Iterator[pa.RecordBatch]:
            own, keys = np.concatenate(held_items), np.concatenate(held_keys)
            for w, name in enumerate(WAVES):
                kind, part, data = zip(*clusters.packs(own, np.ascontiguousarray(keys[:, w * WAVE : (w + 1) * WAVE]), parts))
                yield filled(len(kind), {"kind": pa.array(kind, pa.int32()), "part": pa.array(part, pa.int32()), name: pa.array(data, pa.binary())})

        seen: set[int] = set()
        held_items, held_keys, held = [], [], 0
        for whole in batches:
            for start in range(0, whole.num_rows, 2048):
                part = whole.slice(start, 2048)
                doc, number, items, fresh, new = [], [], [], [], []
                for d, text in enumerate(part.column(2).to_pylist()):
                    for i, line in enumerate(text.encode().lower().split(b"\n")):
                        if own := line.strip():
                            item = xxhash.xxh3_64_intdigest(own)
                            doc.append(d)
                            number.append(i)
                            items.append(item)
                            if item not in seen:
                                seen.add(item)
                                fresh.append(item)
                                new.append(own)
                if len(seen) > REMEMBER:
                    seen.clear()
                if not items:
                    continue
                if new:
                    held_items.append(np.array(fresh, np.uint64).view(np.int64))
                    held_keys.append(sketches.band_keys(line_signatures(new, factors), ROWS))
                    held += len(new)
                if held >= PACK:
                    yield from packed()
                    held_items, held_keys, held = [], [], 0
                who = pa.array(doc)
                yield filled(len(items), {"id": part.column(0).take(who), "h": part.column(1).take(who), "line": pa.array(number, pa.int32()), "item": pa.array(np.array(items, np.uint64).view(np.int64)), "kind": pa.array(np.zeros(len(items), np.int32))})
        if held:
            yield from packed()

    rows = docs.select(address(id_col, text_col).alias("at"), text_of(text_col).alias("text")).select("at.id", "at.h", "text")
    found = rows.mapInArrow(released(kernel), "id long, h long, line int, item long, kind int, part int, " + ", ".join(f"{w} binary" for w in WAVES))
    return found.select(F.struct("id", "h").alias("at"), "line", "item", "kind", "part", *WAVES)


def dropped_lines(docs: DataFrame, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """at, gone array<int>: the numbers of the lines that go, of the documents that lose any."""
    signed = stage(signed_lines(docs, id_col, text_col), "lines-signed", random=True)
    places = stage(signed.filter("kind = 0").select("item", F.struct("at", "line").alias("loc")), "lines-places")
    found = clusters.packed_candidates(signed.filter("kind > 0"), WAVES, "lines")
    unstage(signed)
    reps = stage(places.groupBy("item").agg(F.min("loc").alias("loc"), F.count("*").alias("n")), "lines-items")
    total = places.count()

    def fetch(wanted: DataFrame) -> DataFrame:
        asked = reps.join(wanted, "item", "left_semi").groupBy(F.col("loc.at").alias("at")).agg(F.collect_list(F.struct("item", "loc.line")).alias("asked"))
        # hashed, so that the texts need no sorting; split before the join, so that each is split once
        texts = docs.select(address(id_col, text_col).alias("at"), F.split(text_of(text_col), "\n").alias("lines"))
        met = texts.join(asked.hint("shuffle_hash"), "at")
        return met.select(F.explode(F.transform("asked", lambda a: F.struct(a["item"].alias("item"), F.get("lines", a["line"]).alias("body")))).alias("a")).select("a.*")

    comp = clusters.linked(found, fetch, line_shingles, percent, "lines")
    named = stage(reps.join(comp.withColumnRenamed("node", "item"), "item", "left").filter("n > 1 or comp is not null"), "lines-named")
    unstage(reps, comp)
    least = named.filter("comp is not null").groupBy("comp").agg(F.min("loc").alias("least"), F.count("*").alias("n"))
    # items that occur once and link with nothing stay
    alone = named.filter("comp is null").select("item", "n", F.col("loc").alias("least"))
    joined = clusters.join_counted(named.filter("comp is not null").select("item", F.col("n").alias("rows"), "comp"), least, "comp", named.count(), "inner")
    table = stage(joined.select("item", F.col("rows").alias("n"), "least").unionByName(alone), "lines-kept")
    met = clusters.join_counted(places, table, "item", total, "inner").filter("loc <> least")
    gone = stage(met.groupBy("loc.at").agg(F.collect_set("loc.line").alias("gone")), "lines-gone")
    unstage(places, named, table)
    return gone


def _met(docs: DataFrame, carried: list[Column], percent: int, id_col: str, text_col: str) -> DataFrame:
    """carried, text, lines_in and lines_gone."""
    gone = dropped_lines(docs, percent, id_col, text_col)
    rows = docs.select(*carried, address(id_col, text_col).alias("at"), text_of(text_col).alias("text"))
    # hashed, so that the texts need no sorting
    met = rows.join(gone.hint("shuffle_hash"), "at", "left").withColumn("lines", F.split("text", "\n"))
    kept = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), "gone")
    text = F.when(F.col("gone").isNull(), F.col("text")).otherwise(F.array_join(F.transform(kept, lambda i: F.get("lines", i)), "\n"))
    return met.withColumns({"lines_in": F.size("lines").cast("long"), "lines_gone": F.coalesce(F.size("gone"), F.lit(0)).cast("long")}).withColumn("text", text)


def dedup_lines(docs: DataFrame, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with the kept lines as text."""
    met = _met(docs, [whole_row(docs)], percent, id_col, text_col)
    return met.select(F.col("row").withField("`" + text_col + "`", F.col("text")).alias("row")).select("row.*")


def line_digests(docs: DataFrame) -> DataFrame:
    """doc_id, lines_in, lines_gone, n_chars and text_sha256 of what is left."""
    met = _met(docs, [F.col("doc_id").alias("own")], PERCENT, "doc_id", "text")
    return met.select(F.col("own").alias("doc_id"), "lines_in", "lines_gone", F.length("text").cast("long").alias("n_chars"), F.sha2("text", 256).alias("text_sha256"))
