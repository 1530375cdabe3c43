"""Best-fit decreasing packing of tokenised documents.

Token counts are whole numbers up to the capacity, so the corpus's lengths are a histogram of as many classes.
Best-fit decreasing runs over that histogram: classes from long to short, and a segment tree over remaining
capacities gives the tightest open bins that still fit. Bins of one remaining capacity and history are a run of
consecutive numbers, so one step places all items that the run takes and the outcome equals the item-by-item
algorithm. The plan is a few thousand intervals of a piece's rank in its class, whatever the corpus size. Ranks
come from counters in each task plus one offset per task and class.

Defined results: a null or empty text is one piece that holds the end id alone; a longer document is cut from its
end, so only its first piece may be shorter than the capacity; repeated rows are packed apart; an empty table
gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import os
import re
import unicodedata
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mixscan.llm.common import stage, text_of, worker_state

CAPACITY = 1024
END_ID = 2
#: Pre-tokens a worker remembers.
REMEMBER = 400_000
#: Offsets (task, class) that may be broadcast, of 24 bytes each; beyond it they are joined by a shuffle.
BROADCAST_OFFSETS = 200_000
PLAIN = 0x250  # characters below it have long had their Unicode categories


def _byte_letters() -> dict[int, str]:
    """The byte-level alphabet: printable Latin-1 bytes stand for themselves, the others for letters from 256 on."""
    own = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
    rest = [b for b in range(256) if b not in own]
    return {b: chr(b) for b in own} | {b: chr(256 + i) for i, b in enumerate(rest)}


def _pretoken_pattern() -> re.Pattern:
    """The byte-level tokenizer's split rule for texts of characters below PLAIN."""
    kinds = {"L": "", "N": ""}
    for c in range(PLAIN):
        k = unicodedata.category(chr(c))[0]
        if k in kinds:
            kinds[k] += re.escape(chr(c))
    letter, digit, space = kinds["L"], kinds["N"], r"\t\n\x0b\x0c\r \x85\xa0"
    return re.compile(f"'s|'t|'re|'ve|'m|'ll|'d| ?[{letter}]+| ?[{digit}]+| ?[^{space}{letter}{digit}]+|[{space}]+(?![^{space}])|[{space}]+")


class ByteBpe:
    """Ids as the tokenizers library gives them, with pre-tokens remembered."""

    def __init__(self, definition: str) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tool = Tokenizer.from_str(definition)
        self.model = self.tool.model
        self.special = [t.content for t in self.tool.get_added_tokens_decoder().values()]
        self.split = _pretoken_pattern().findall
        self.odd = re.compile(f"[^\\x00-{chr(PLAIN - 1)}]").search
        self.letters = _byte_letters()
        self.known: dict[str, bytes] = {}
        self.joined = re.compile(r"[\t\n\x0b\x0c\r \x85\xa0] |^ | $").search
        self.words: dict[str, bytes] = {}

    def learn(self, pretoken: str) -> bytes:
        spelt = pretoken.encode().decode("latin-1").translate(self.letters)
        ids = b"".join([t.id.to_bytes(4, "little") for t in self.model.tokenize(spelt)])
        if len(self.known) < REMEMBER:
            self.known[pretoken] = ids
        return ids

    def encode(self, text: str) -> bytes:
        """Little-endian unsigned 32-bit ids."""
        if self.odd(text) or any(s in text for s in self.special):
            return np.array(self.tool.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        if self.joined(text):
            return self.pretokens(text)
        # No white space in front of a space: every space starts a pre-token, so words are independent.
        first, *words = text.split(" ")
        get = self.words.get
        return self.pretokens(first) + b"".join([get(w) or self.word(w) for w in words])

    def pretokens(self, text: str) -> bytes:
        get = self.known.get
        return b"".join([get(p) or self.learn(p) for p in self.split(text)])

    def word(self, word: str) -> bytes:
        ids = self.pretokens(f" {word}")
        if len(self.words) < REMEMBER:
            self.words[word] = ids
        return ids


def tokenizer(definition: str) -> ByteBpe:
    known = worker_state("byte_bpe", dict)
    key = hashlib.sha256(definition.encode()).digest()
    if key not in known:
        known[key] = ByteBpe(definition)
    return known[key]


def cut(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n ids; only the first may be shorter than the capacity."""
    if n <= capacity:
        return [(0, n)]
    first = n % capacity or capacity
    return [(0, first), *((s, capacity) for s in range(first, n, capacity))]


def tokenised_pieces(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, end_id: int = END_ID, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, nth (earlier pieces of this length in the task) and, if asked for, ids as bytes."""
    with open(tokenizer_path, encoding="utf-8") as f:
        definition = f.read()
    names = ["doc_id", "piece", "start", "length", "ids_crc32", "nth", *(["ids"] if with_ids else [])]
    types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), *([pa.binary()] if with_ids else [])]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool, end = tokenizer(definition), end_id.to_bytes(4, "little")
        seen = [0] * (capacity + 1)
        for whole in batches:
            for at in range(0, whole.num_rows, 1024):
                part, rows = whole.slice(at, 1024), []
                for doc, text in zip(part.column(0).to_pylist(), part.column(1), strict=True):
                    ids = tool.encode(text.as_py()) + end
                    for i, (start, length) in enumerate(cut(len(ids) // 4, capacity)):
                        own = ids[4 * start : 4 * (start + length)]
                        rows.append((doc, i, start, length, zlib.crc32(own), seen[length], *([own] if with_ids else [])))
                        seen[length] += 1
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), types, strict=True)], names=names)

    narrow = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_of(text_col).alias("text"))
    return narrow.mapInArrow(kernel, "doc_id long, piece int, start long, length long, ids_crc32 long, nth long" + ", ids binary" * with_ids)


class TightestFit:
    """Segment tree over remaining capacities: the smallest one of at least a size that has open bins."""

    def __init__(self, capacity: int) -> None:
        self.width = 1 << capacity.bit_length()
        self.open = [0] * (2 * self.width)

    def add(self, at: int, n: int) -> None:
        at += self.width
        while at:
            self.open[at] += n
            at >>= 1

    def at_least(self, size: int) -> int | None:
        node = size + self.width
        if self.open[node]:
            return size
        while node > 1:
            if node % 2 == 0 and self.open[node + 1]:
                node += 1
                while node < self.width:
                    node = 2 * node if self.open[2 * node] else 2 * node + 1
                return node - self.width
            node >>= 1
        return None


def plan_bins(histogram: dict[int, int], capacity: int) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """Best-fit decreasing of ``histogram`` (length: items). Rows (length, first rank, first bin, offset, items a bin), and the number of bins.

    The item of rank r goes to bin first bin + (r - first rank) // items, as its (r - first rank) % items-th there.
    """
    rows, bins = [], 0
    runs: dict[int, list[tuple[int, int]]] = {}
    tree = TightestFit(capacity)

    def put(left: int, first: int, n: int) -> None:
        if n and left:
            runs.setdefault(left, []).append((first, n))
            tree.add(left, 1)

    for length in sorted(histogram, reverse=True):
        todo, rank = histogram[length], 0
        while todo:
            room = tree.at_least(length)
            if room is None:
                room, first, n = capacity, bins, -(-todo // (capacity // length))
                bins += n
            else:
                first, n = runs[room].pop()
                tree.add(room, -1)
            each = room // length
            take = min(todo, n * each)
            rows.append((length, rank, first, capacity - room, each))
            full, rest = divmod(take, each)
            put(room - each * length, first, full)
            if rest:
                put(room - rest * length, first + full, 1)
            used = full + bool(rest)
            put(room, first + used, n - used)
            todo, rank = todo - take, rank + take
    return rows, bins


def place(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """pieces: length, nth and more. Returns them (without nth) with sequence_id and offset."""
    staged = stage(pieces.withColumn("part", F.spark_partition_id()), "packing-pieces")
    per_task = staged.groupBy("part", "length").agg(F.count("*").alias("n"))
    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = stage(per_task.select("part", "length", "n", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("shift")), "packing-offsets")
    histogram = {r["length"]: r["n"] for r in offsets.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    rows, _ = plan_bins(histogram, capacity)
    plan = np.array(sorted(rows), np.int64).reshape(-1, 5)
    shift = offsets.select("part", "length", "shift")
    ranked = staged.join(F.broadcast(shift) if shift.count() <= BROADCAST_OFFSETS else shift, ["part", "length"])
    keep = [c for c in pieces.columns if c != "nth"]
    ranked = ranked.select(*keep, (F.col("nth") + F.col("shift")).alias("rank"))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys = plan[:, 0] << 44 | plan[:, 1]
        for b in batches:
            rank, length = b.column("rank").to_numpy(), b.column("length").to_numpy()
            row = plan[np.searchsorted(keys, length << 44 | rank, "right") - 1]
            bin_, nth = np.divmod(rank - row[:, 1], row[:, 4])
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in keep), pa.array(row[:, 2] + bin_), pa.array(row[:, 3] + nth * length)], names=[*keep, "sequence_id", "offset"])

    schema = ", ".join(f"`{c}` {t}" for c, t in ranked.drop("rank").dtypes)
    return ranked.mapInArrow(kernel, f"{schema}, sequence_id long, offset long")


def pack_documents(docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, (ids,) sequence_id, offset: a row per piece."""
    return place(tokenised_pieces(docs, tokenizer_path, capacity, with_ids=with_ids), capacity)


def sequences(packed: DataFrame) -> DataFrame:
    """sequence_id and its ids as bytes, of pieces packed with_ids; a sequence has few pieces by its capacity."""
    rows = packed.groupBy("sequence_id").agg(F.sort_array(F.collect_list(F.struct("offset", "ids"))).alias("rows"))
    return rows.select("sequence_id", F.expr("aggregate(rows, cast('' as binary), (a, r) -> concat(a, r.ids))").alias("ids"))
