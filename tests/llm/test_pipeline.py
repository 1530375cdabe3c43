"""The corpus pipeline on a small table: every stage against brute force on what the stage before kept."""

from mixscan import _tokenizer_assets
import zlib
from collections import defaultdict

import numpy as np
import pytest
from tokenizers import Tokenizer

import corpus_pipeline
from mixscan.llm import packing, quality
from tests.llm.test_operators import CLASHING, DOCS, SCHEMA, Groups, extras, lines_left, sanitised


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("corpus"))
    rows = [(i, t, "en", None, -1, *extras(k)) for k, (i, t) in enumerate(DOCS)]
    spark.createDataFrame(rows, SCHEMA).repartition(3).write.parquet(f"{path}/documents.parquet")
    good = {i for i, t in DOCS if i is not None and len((t or "").split()) > 3}
    spark.createDataFrame([(i, int(i in good), 0) for i in range(300) if i % 7], "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    return path


def near_left(rows):
    sets = []
    for _, _, t in rows:
        w = (t or "").encode().lower().split()
        k = min(5, len(w))
        sets.append({tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if w else set())
    g = Groups()
    for a in range(len(rows)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 80 * (len(sets[a]) + len(sets[b]) - both):
                g.link(a, b)
    ids = defaultdict(list)
    for a, (_, i, _) in enumerate(rows):
        if i is not None:
            ids[g.find(a)].append(i)
    return {k for a, (k, i, _) in enumerate(rows) if not sets[a] or i == min(ids[g.find(a)], default=None)}


def test_stages(spark, tables, tmp_path):
    docs = spark.read.parquet(f"{tables}/documents.parquet")
    model = quality.fit(docs, spark.read.parquet(f"{tables}/labels.parquet"))
    edge = float(model.thresholds[-1])
    for name, step in corpus_pipeline.STAGES[:-1]:
        before = [(r["item"] // 100, r["doc_id"], r["text"]) for r in docs.collect()]
        out = step(spark, docs, tables)
        assert out.columns == docs.columns, name
        out.write.parquet(f"{tmp_path}/{name}")
        docs = spark.read.parquet(f"{tmp_path}/{name}")
        rows = docs.collect()
        got = {r["item"] // 100: r["text"] for r in rows}
        assert len(got) == len(rows) and all(tuple(r[c] for c in CLASHING) == extras(r["item"] // 100) for r in rows)
        if name == "quality":
            want = {k: t for k, _, t in before if sum(float(model.weights[f]) for f in quality.features(t or "")) >= edge}
            assert 0 < len(want) < len(before)
        elif name == "lines":
            want = {k: t for (k, _, _), (t, _) in zip(before, lines_left([x[1:] for x in before]))}
        elif name == "near":
            stay = near_left(before)
            want = {k: t for k, _, t in before if k in stay}
        else:
            want = {k: t for (k, _, _), (_, t) in zip(before, sanitised([x[1:] for x in before]))}
        assert got == want, name
        if name in ("lines", "pii"):
            assert all(r["n_chars"] == len(r["text"]) for r in rows)
    tool, left, bins = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")), defaultdict(list), defaultdict(list)
    for r in corpus_pipeline.STAGES[-1][1](spark, docs, tables).collect():
        left[(r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"])].append(r["sequence_id"])
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    want = defaultdict(int)
    for r in rows:
        ids = [*tool.encode(r["text"], add_special_tokens=False).ids, 2]
        for k, (start, length) in enumerate(packing.cut(len(ids), 1024)):
            want[(r["doc_id"], k, start, length, zlib.crc32(np.array(ids[start : start + length], "<u4").tobytes()))] += 1
    assert {k: len(v) for k, v in left.items()} == dict(want)
    for own in bins.values():
        ends = np.cumsum([n for _, n in sorted(own)])
        assert [o for o, _ in sorted(own)] == [0, *ends[:-1]] and ends[-1] <= 1024


def test_empty_tables(spark, tables):
    docs = spark.read.parquet(f"{tables}/documents.parquet").filter("doc_id < -5")
    for _, step in corpus_pipeline.STAGES:
        assert step(spark, docs, tables).count() == 0
