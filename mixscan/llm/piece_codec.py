"""Encoding and decoding with a merge-type (BPE) piece model, exactly as the sentencepiece library does.

The encoder backtracks: at each position it tries the vocabulary's matches, longest first (all found by one
Aho-Corasick pass), keeps one only if it is compatible with the token before it, and marks positions from which
nothing led on in a bitfield. Two tokens are compatible if re-merging their joint string gives just these two.
Scores of most pieces differ, which makes that local test enough; only runs of the space mark share a score, and
strings with two marks in a row are merged outright. No piece has a mark after another character, so texts are
encoded word by word, and a worker keeps the words it has seen up to a bound.

Defined results: null and empty texts have no ids and decode to the empty text; characters outside the vocabulary
become byte pieces; repeated rows repeat; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import heapq
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mixscan.llm.common import text_of, worker_state

MARK = "▁"
#: Words a worker remembers.
REMEMBER = 400_000
#: Rows of an output batch.
BATCH = 512


class PieceCodec:
    def __init__(self, model: bytes) -> None:
        import ahocorasick
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_proto=model)
        n = sp.get_piece_size()
        plain = [i for i in range(n) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i) or sp.is_unused(i))]
        self.text = [sp.id_to_piece(i) for i in range(n)]
        self.byte = {i: int(self.text[i][1:-1], 16) for i in range(n) if sp.is_byte(i)}
        self.byte_id = {b: i for i, b in self.byte.items()}
        self.id = {self.text[i]: i for i in plain}
        self.score = {self.text[i]: sp.get_score(i) for i in plain}
        self.known = {p for p in self.id if len(p) == 1}
        shared = {s for s, k in Counter(v for p, v in self.score.items() if len(p) > 1).items() if k > 1}
        if len(self.byte_id) != 256 or not {c for p in self.id for c in p} <= self.known or any(MARK in p.lstrip(MARK) for p in self.id) or any(p.strip(MARK) for p, s in self.score.items() if s in shared and len(p) > 1):
            raise ValueError("the model needs byte pieces, all single characters, marks in front only and different scores")
        self.trie = ahocorasick.Automaton()
        for p, i in self.id.items():
            self.trie.add_word(p, (len(p), i))
        self.trie.make_automaton()
        self.fits: dict[int, bool] = {}
        self.words: dict[str, tuple[bytes, str]] = {}

    def merged(self, s: str) -> list[int]:
        """The ids that merging gives: the best-scored neighbours first, the leftmost of equals. Known characters only."""
        sym, score = list(s), self.score
        left, right = list(range(-1, len(sym) - 1)), [*range(1, len(sym)), -1]
        heap: list[tuple] = []

        def offer(i: int, j: int) -> None:
            both = sym[i] + sym[j]
            if both in score:
                heapq.heappush(heap, (-score[both], i, j, both))

        for i in range(len(sym) - 1):
            offer(i, i + 1)
        while heap:
            _, i, j, both = heapq.heappop(heap)
            if not sym[i] or not sym[j] or right[i] != j or sym[i] + sym[j] != both:
                continue
            sym[i], sym[j] = both, ""
            right[i] = right[j]
            if right[i] >= 0:
                left[right[i]] = i
                offer(i, right[i])
            if left[i] >= 0:
                offer(left[i], i)
        return [self.id[x] for x in sym if x]

    def compatible(self, a: int, b: int) -> bool:
        key = a << 32 | b
        fit = self.fits.get(key)
        if fit is None:
            if len(self.fits) > REMEMBER:
                self.fits.clear()
            fit = self.fits[key] = self.merged(self.text[a] + self.text[b]) == [a, b]
        return fit

    def backtracked(self, s: str) -> list[int]:
        """The ids of known characters without two marks in a row."""
        starts: list[list] = [[] for _ in s]
        for end, match in self.trie.iter(s):
            starts[end + 1 - match[0]].append(match)  # of one start, ends come in order: the longest is last
        failed, path, at, k, n = bytearray(len(s) + 1), [], 0, len(starts[0]) - 1, len(s)
        while at < n:
            here = starts[at]
            while k >= 0:
                length, token = here[k]
                if not failed[at + length] and (not path or self.compatible(path[-1][2], token)):
                    break
                k -= 1
            if k >= 0:
                path.append((at, k, token))
                at += length
                k = len(starts[at]) - 1 if at < n else 0
            else:
                failed[at] = 1
                at, k, _ = path.pop()
                k -= 1
        return [p[2] for p in path]

    def encode_word(self, s: str) -> list[int]:
        ids: list[int] = []
        run = 0
        for i, c in enumerate(s):
            if c not in self.known:
                ids += self.encode_known(s[run:i])
                ids += [self.byte_id[b] for b in c.encode()]
                run = i + 1
        return ids + self.encode_known(s[run:])

    def encode_known(self, s: str) -> list[int]:
        return [] if not s else self.merged(s) if MARK * 2 in s else self.backtracked(s)

    def decode(self, ids: list[int]) -> str:
        """The text of ids; a mark in front goes, as the encoder puts one there."""
        return self.decode_inside(ids).removeprefix(" ")

    def decode_inside(self, ids: list[int]) -> str:
        out, held = [], bytearray()
        for i in ids:
            if i in self.byte:
                held.append(self.byte[i])
                continue
            if held:
                out.append(held.decode("utf-8", "replace"))
                held = bytearray()
            out.append(self.text[i].replace(MARK, " "))
        return "".join(out) + held.decode("utf-8", "replace")

    def word(self, part: str, marks: int = 1) -> tuple[bytes, str]:
        """Little-endian 32-bit ids of ``marks`` marks and the part, and what they decode to."""
        ids = self.encode_word(MARK * marks + part)
        back = self.decode_inside(ids)
        found = (b"".join(i.to_bytes(4, "little") for i in ids), part if back == f" {part}" else back[1:] if back[:1] == " " else back)
        if marks == 1 and len(self.words) < REMEMBER:
            self.words[part] = found
        return found

    def encode(self, text: str) -> tuple[bytes, str]:
        """Ids as bytes, and the decoded text."""
        if not text:
            return b"", ""
        parts, get = text.replace(MARK, " ").split(" "), self.words.get
        if "" not in parts:
            rows = [get(p) or self.word(p) for p in parts]
        else:
            rows, marks = [], 0
            for p in parts:
                if p:
                    rows.append(self.word(p, marks + 1) if marks else get(p) or self.word(p))
                    marks = 0
                else:
                    marks += 1
            if marks:
                rows.append(self.word("", marks))
        return b"".join([r[0] for r in rows]), " ".join([r[1] for r in rows])


def codec(model: bytes) -> PieceCodec:
    known = worker_state("codecs", dict)
    key = hashlib.sha256(model).digest()
    if key not in known:
        known[key] = PieceCodec(model)
    return known[key]


def encode_texts(docs: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, ids array<int>, decoded string. The model is read by the driver and travels with the task."""
    with open(model_path, "rb") as f:
        model = f.read()

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = codec(model)
        for whole in batches:
            for at in range(0, whole.num_rows, BATCH):
                part = whole.slice(at, BATCH)
                found = [tool.encode(t) for t in part.column(1).to_pylist()]
                offsets, n = [0], 0
                for ids, _ in found:
                    n += len(ids) // 4
                    offsets.append(n)
                flat = pa.Array.from_buffers(pa.int32(), n, [None, pa.py_buffer(b"".join([x[0] for x in found]))])
                ids = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), flat)
                yield pa.RecordBatch.from_arrays([part.column(0), ids, pa.array([x[1] for x in found], pa.string())], names=["id", "ids", "decoded"])

    narrow = docs.select(F.col(id_col).cast("long").alias("id"), text_of(text_col).alias("text"))
    return narrow.mapInArrow(kernel, "id long, ids array<int>, decoded string").withColumnRenamed("id", id_col)


def encoding_digests(docs: DataFrame, model_path: str) -> DataFrame:
    coded = encode_texts(docs, model_path)
    joined = F.concat_ws(",", F.col("ids").cast("array<string>"))
    return coded.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), F.sha2(joined, 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))
