"""Exact deduplication behind a two-pass Bloom filter, with DataFrame operations only.

Pass 1 sets two bits of one 64-bit word per row hash and keeps the bits that two or more rows hit; only 8-byte bit
numbers, counted before the exchange, travel. Words without such a bit are not stored, so the filter grows with the
repeated rows and not with all. Pass 2 tests every row against it: a row with a bit that nobody else hit has no equal
and goes straight to the result. The others alone shuffle, by their full SHA-256. The filter's false positives cost
an exchange of 40 bytes and never change the result. A filter of more than BROADCAST_WORDS words is not broadcast:
then the hashes and ids (48 bytes a row, never the texts) meet its words in one exchange.

Defined results: a null text counts as empty; empty texts equal each other; of rows that repeat the same id and
text exactly one is kept; a null id is smaller than any other; an empty table gives no rows; other columns are
ignored, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from mixscan.llm.common import fold_ascii, stage

#: Filter words that may be broadcast, of 16 bytes each.
BROADCAST_WORDS = 1 << 20
#: A group with more than 1/HOT_PARTS of the rows is hot, so there are fewer than HOT_PARTS hot groups.
HOT_PARTS = 1000


def _word(n_words: int) -> Column:
    return F.pmod(F.col("h"), F.lit(n_words))


def _bits() -> list[Column]:
    """The two bits of a row, both in its word; they may be the same."""
    other = F.xxhash64("h", F.lit(1))
    return [other.bitwiseAND(F.lit(63)).cast("int"), F.shiftrightunsigned(other, 6).bitwiseAND(F.lit(63)).cast("int")]


def repeated_bits(hashed: DataFrame, n_words: int) -> DataFrame:
    """word, bits: 64 bits a word, of the filter bits that at least two rows of ``hashed`` (h) set."""
    slots = F.array_distinct(F.array(*(_word(n_words) * 64 + b for b in _bits())))
    hit = hashed.select(F.explode(slots).alias("slot")).groupBy("slot").agg(F.count("*").alias("n")).filter("n >= 2")
    return hit.groupBy(F.shiftright("slot", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(slot & 63 as int))")).alias("bits"))


def mark_repeated(hashed: DataFrame, bits: DataFrame, n_words: int, small: bool) -> DataFrame:
    """Adds ``maybe``: false where the row's hash occurs once for sure. Both bits are in one word, so one look-up does."""
    one, two = _bits()
    set_ = lambda b: F.call_function("shiftright", F.col("bits"), b).bitwiseAND(F.lit(1)) == 1
    met = hashed.withColumn("word", _word(n_words)).join(F.broadcast(bits) if small else bits, "word", "left")
    return met.withColumn("maybe", F.coalesce(set_(one) & set_(two), F.lit(False))).drop("word", "bits")


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", normalise=fold_ascii, bits_per_row: int = 64) -> DataFrame:
    """One row per row of ``docs``: its id, keep_id, group_size, kept, text_sha256. The largest id of equal texts stays."""
    sha = F.unhex(F.sha2(normalise(F.col(text_col)).cast("binary"), 256))
    base = docs.select(F.col(id_col).cast("long").alias("id"), sha.alias("sha"))
    base = stage(base.select("id", "sha", F.xxhash64("sha").alias("h"), F.monotonically_increasing_id().alias("row")), "exact-hashes")
    n = base.count()
    n_words = max(16, -(-n * bits_per_row // 64))
    bits = stage(repeated_bits(base, n_words), "exact-filter")
    marked = mark_repeated(base, bits, n_words, bits.count() <= BROADCAST_WORDS)

    alone = marked.filter(~F.col("maybe")).select("id", "sha", F.col("id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"), F.lit(True).alias("kept"))
    found = marked.filter("maybe").select("id", "sha", "row")
    groups = stage(found.groupBy("sha").agg(F.max(F.struct("id", "row")).alias("keep"), F.count("*").alias("group_size")), "exact-groups")
    hot = F.col("group_size") * HOT_PARTS > n
    by_hot = found.join(F.broadcast(groups.filter(hot)), "sha", "left")
    rest = by_hot.filter("keep is null").select("id", "sha", "row").join(groups.filter(~hot), "sha")
    grouped = by_hot.filter("keep is not null").unionByName(rest)
    grouped = grouped.select("id", "sha", F.col("keep.id").alias("keep_id"), "group_size", (F.col("row") == F.col("keep.row")).alias("kept"))
    out = alone.unionByName(grouped)
    return out.select(F.col("id").alias(id_col), "keep_id", "group_size", "kept", F.lower(F.hex("sha")).alias("text_sha256"))


def keep_one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` whose id stays; for tables with unique ids."""
    kept = exact_groups(docs, id_col, text_col).filter("kept").select(id_col)
    return docs.join(kept, id_col, "left_semi")


ORACLE_SQL = f"""
WITH t AS (SELECT doc_id, translate(coalesce("text", ''), '{"ABCDEFGHIJKLMNOPQRSTUVWXYZ"}', '{"abcdefghijklmnopqrstuvwxyz"}') AS norm FROM documents)
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = max(doc_id) OVER w AS kept, sha256(norm) AS text_sha256
FROM t WINDOW w AS (PARTITION BY norm)
"""
