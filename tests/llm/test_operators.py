"""Every operator on small tables with nulls, empty and long texts, ties, repeated rows and clashing columns, against brute force."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
from mixscan import _tokenizer_assets
import pytest
import regex
import sentencepiece
from tokenizers import Tokenizer

from mixscan.llm import clusters, exact_dedup, license_scan, line_dedup, near_dedup, packing, pii, piece_codec, quality, reshard, vector_links

#: Columns whose names the operators use themselves; every row has its own values in them.
CLASHING = "item h key n _k rank size row at gone part loc comp lines_in lines_gone tails expected_grade scored c0 base masked t id body line word bits shard slot old".split()
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"{c} long" for c in CLASHING)


def extras(k):
    return tuple(100 * k + j for j in range(len(CLASHING)))


def make_docs():
    rng = random.Random(11)
    words = ["alpha", "beta", "gamma", "delta", "Über", "naïve", "omega", "sigma", "kappa", "lambda", "theta", "zeta"]
    sentence = lambda k: " ".join(rng.choice(words) for _ in range(k))
    long_doc = "\n".join(sentence(30) for _ in range(60))
    near = sentence(200)
    rows = [(0, None), (1, ""), (2, ""), (3, "   \n\n "), (4, "Hello World"), (5, "hello world"), (6, "hello world"), (6, "hello world"), (None, "hello world"), (None, None), (7, long_doc), (8, long_doc.replace("alpha", "alphas", 2)), (9, "word"), (10, "x" * 70_000)]
    for i in range(20):
        cut = near.split(" ")
        cut[rng.randrange(len(cut))] = f"edit{i}"
        rows.append((20 + i, " ".join(cut)))
    for i in range(30):
        rows.append((100 + i, f"{sentence(25)}\nLicensed under the Apache License, Version 2.0.\n{sentence(12)}"))
    for i in range(8):
        rows.append((200 + i, f"{sentence(6)} Quasimodo{'' if i < 6 else 'x'} wrote to bell.{i % 2}@tower.example.org {sentence(6)} 10.0.0.{i} or +1 (389) 555-501{i} and 4111 1111 1111 1111"))
    return rows


DOCS = make_docs()


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, "en", None if (i or 0) % 5 == 0 else f"s{(i or 0) % 3}", 0, *extras(k)) for k, (i, t) in enumerate(DOCS)], SCHEMA).repartition(3).cache()


def numbered(rows):
    """Each row's number in DOCS, by its extra columns; these must have passed through unchanged."""
    out = []
    for r in rows:
        k = r["item"] // 100
        assert tuple(r[c] for c in CLASHING) == extras(k) and r["doc_id"] == DOCS[k][0]
        out.append(k)
    return out


@pytest.fixture(scope="module")
def none(docs):
    return docs.filter("doc_id < -5")


class Groups(dict):
    def find(self, a):
        self.setdefault(a, a)
        while self[a] != a:
            a = self[a]
        return a

    def link(self, a, b):
        a, b = self.find(a), self.find(b)
        self[max(a, b)] = min(a, b)


def test_reshard(docs, none):
    rows = reshard.assign_shards(docs, 7).collect()
    assert Counter(r["doc_id"] for r in rows) == Counter(i for i, _ in DOCS)
    by = defaultdict(list)
    for r in rows:
        by[r["shard"]].append(r["slot"])
    sizes = [len(by[s]) for s in range(7)]
    assert max(sizes) - min(sizes) <= 1
    assert all(sorted(v) == list(range(len(v))) for v in by.values())
    want = Counter((i, len((t or "").encode()) + 16, zlib.crc32((t or "").encode())) for i, t in DOCS)
    assert Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in rows) == want
    assert reshard.assign_shards(none).count() == 0


def test_affected_files_are_rewritten(spark, tmp_path):
    """Null and repeated ids, repeated rows and a heavy shard: every shard's rows before and after."""
    rows = [(None if i % 9 == 0 else i % 40, None if i % 13 == 0 else "é" * (i % 50), i, 0 if i % 3 else i % 4) for i in range(400)] + [(7, "same", 1, 1)] * 30
    source, target = str(tmp_path / "old"), str(tmp_path / "new")
    spark.createDataFrame(rows, "doc_id long, text string, place long, shard int").write.partitionBy("shard").parquet(source)
    told = {r["shard"]: r for r in reshard.rewrite_affected(spark, source, target, 6).collect()}
    new = [tuple(r) for r in spark.read.parquet(target).select("doc_id", "text", "place", "shard").collect()]
    rewritten = {s for s, r in told.items() if r["rewritten"]}
    assert {r[3] for r in new} == rewritten
    every = new + [r for r in rows if r[3] not in rewritten]
    assert Counter(r[:3] for r in every) == Counter(r[:3] for r in rows)
    sizes = Counter(r[3] for r in every)
    assert set(sizes) == set(range(6)) and max(sizes.values()) - min(sizes.values()) <= 1
    assert sizes == {s: r["rows"] for s, r in told.items()}
    # what must move is what a shard holds beyond its share, and its smallest rows do
    most, moved = -(-len(rows) // 6), 0
    for s in range(4):
        own = sorted((len((t or "").encode()) + 16 for _, t, _, k in rows if k == s), reverse=True)
        moved += max(0, len(own) - most)
    assert moved <= sum(r["moved_in"] for r in told.values()) <= moved + 6


def test_capacities():
    blocks = {0: [(5, 500)], 1: [(5, 50)], 2: [(5, 5)]}
    cuts, cost = reshard.plan_transfers(blocks, 3, [5, 2, 9])
    assert cost["rows_moved"] == 3 and cost["bytes_moved"] == 30 and sum(b - a for _, a, b, _, _ in cuts) == 15
    with pytest.raises(ValueError):
        reshard.plan_transfers(blocks, 3, [5, 5, 4])


def test_flow_moves_the_fewest_bytes():
    blocks = {0: [(3, 300), (3, 30)], 1: [(1, 50)], 9: [(2, 10)]}
    cuts, cost = reshard.plan_transfers(blocks, 3)
    assert sum(b - a for _, a, b, _, _ in cuts) == 9
    assert cost["rows_moved"] == 5 and cost["bytes_moved"] == 40
    net = reshard.FlowNetwork()
    for a, b, c, w in [("s", "a", 3, 1), ("s", "b", 2, 2), ("a", "t", 2, 3), ("a", "b", 2, 1), ("b", "t", 4, 1)]:
        net.arc(a, b, c, w)
    assert net.solve("s", "t") == (5, 16)


def test_license_scan(docs, none):
    got = Counter((r["doc_id"], r["unit"], r["unit_no"], r["license"]) for r in license_scan.scan_licenses(docs).collect())
    want = Counter()
    grams = {k: set(license_scan.bigrams_of(t)) for k, t in license_scan.TEMPLATES.items()}
    for i, t in DOCS:
        t = t or ""
        paras = re.split(r"\n[ \t]*\n", t)
        units = [("line", k, u) for k, u in enumerate(t.split("\n"))] + [("paragraph", k, u) for k, u in enumerate(paras) if "\n" in u] + ([("text", 0, t)] if len(paras) > 1 else [])
        for kind, k, u in units:
            b = set(license_scan.bigrams_of(u))
            for name, g in grams.items():
                if b and 200 * len(b & g) >= 80 * (len(b) + len(g)):
                    want[(i, kind, k, name)] += 1
    assert got == want and sum(want.values()) >= 30
    assert license_scan.scan_licenses(none).count() == 0


def fold(t):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")


def test_exact_dedup(docs, none):
    rows = exact_dedup.exact_groups(docs).collect()
    by = defaultdict(list)
    for i, t in DOCS:
        by[hashlib.sha256(fold(t).encode()).hexdigest()].append(i)
    assert len(rows) == len(DOCS)
    for r in rows:
        own = by[r["text_sha256"]]
        keep = max((i for i in own if i is not None), default=None)
        assert (r["keep_id"], r["group_size"]) == (keep, len(own))
        assert not r["kept"] or r["doc_id"] == keep
    assert Counter(r["text_sha256"] for r in rows if r["kept"]) == Counter(by.keys())
    assert exact_dedup.exact_groups(none).count() == 0
    before, exact_dedup.BROADCAST_WORDS = exact_dedup.BROADCAST_WORDS, -1
    try:
        assert Counter(exact_dedup.exact_groups(docs, bits_per_row=4).drop("kept").collect()) == Counter(r[:3] + r[4:] for r in map(tuple, rows))
    finally:
        exact_dedup.BROADCAST_WORDS = before


def linked_docs(words_each):
    sets = []
    for i, t in DOCS:
        w = (t or "").encode().lower().split()
        k = min(words_each, len(w))
        sets.append({tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if w else set())
    g = Groups()
    for a in range(len(sets)):
        for b in range(a):
            if sets[a] and sets[b]:
                both = len(sets[a] & sets[b])
                if 100 * both >= 80 * (len(sets[a]) + len(sets[b]) - both):
                    g.link(a, b)
    return sets, g


def component_ids(words_each):
    sets, g = linked_docs(words_each)
    members = defaultdict(list)
    for k in range(len(DOCS)):
        members[g.find(k)].append(DOCS[k][0])
    ids = [[m for m in members[g.find(k)] if m is not None] for k in range(len(DOCS))]
    return sets, [min(ids[k], default=None) if sets[k] else i for k, (i, _) in enumerate(DOCS)]


def test_near_dedup(docs, none):
    sets, low = component_ids(4)
    want = Counter((i, len(sets[k]), low[k], i == low[k]) for k, (i, _) in enumerate(DOCS))
    assert Counter(tuple(r) for r in near_dedup.group_digests(docs).collect()) == want
    assert near_dedup.group_digests(none).count() == 0


def test_one_document_of_each_group_stays(docs, none):
    _, low = component_ids(5)
    kept = near_dedup.keep_one_of_each(docs)
    assert kept.columns == docs.columns
    assert sorted(numbered(kept.collect())) == [k for k, (i, _) in enumerate(DOCS) if i == low[k]]
    assert near_dedup.keep_one_of_each(none).count() == 0


ASCII_SPACE = " \t\n\r\x0b\x0c"


def eights(line):
    """The set of a line's shingles of eight characters, by slicing."""
    line = line.strip(ASCII_SPACE)
    line = "".join(c.lower() if "A" <= c <= "Z" else c for c in line)
    return {line[i : i + 8] for i in range(max(1, len(line) - 7))} if line else set()


def lines_left(rows):
    """rows: id, text. Each row's text without the lines that go, and their number, by comparing all pairs of lines."""
    keys = sorted({(i is not None, i or 0, t or "") for i, t in rows})
    lines = [(key, n, eights(u)) for key in keys for n, u in enumerate(key[2].split("\n")) if eights(u)]
    g = Groups()
    for a in range(len(lines)):
        for b in range(a):
            both = len(lines[a][2] & lines[b][2])
            if 100 * both >= 80 * (len(lines[a][2]) + len(lines[b][2]) - both):
                g.link(a, b)
    gone = defaultdict(set)
    for k, (key, n, _) in enumerate(lines):
        if g.find(k) != k:
            gone[key].add(n)
    out = []
    for i, t in rows:
        own = gone[(i is not None, i or 0, t or "")]
        out.append(("\n".join(u for n, u in enumerate((t or "").split("\n")) if n not in own), len(own)))
    return out


def test_line_dedup(docs, none):
    want = lines_left(DOCS)
    assert sum(n for _, n in want) > 40
    got = line_dedup.dedup_lines(docs)
    assert got.columns == docs.columns
    rows = got.collect()
    assert {k: r["text"] for k, r in zip(numbered(rows), rows)} == {k: t for k, (t, _) in enumerate(want)}
    digests = Counter((r["doc_id"], r["lines_gone"], r["text_sha256"]) for r in line_dedup.line_digests(docs).collect())
    assert digests == Counter((i, n, hashlib.sha256(t.encode()).hexdigest()) for (i, _), (t, n) in zip(DOCS, want))
    assert line_dedup.dedup_lines(none).count() == 0


def test_lines_of_all_alphabets(spark):
    rng = random.Random(9)
    alphabet = ["a quick brown fox jumps over it", "über straße größe fließt", "ελληνικά γράμματα εδώ", "漢字かな交じり文を読む", "emoji 😀 in a line 😀 twice", "Ārzemju vēstule šodien"]
    rows = []
    for i in range(60):
        base = " ".join(rng.choice(alphabet) for _ in range(4))
        own = list(base * 2)
        own[rng.randrange(len(own))] = rng.choice("xyzäš漢")
        rows.append((None if i % 17 == 0 else i % 40, f"{base * 2}\n{''.join(own)}\n short {i}\nß"))
    got = line_dedup.line_digests(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()
    sha = lambda t: hashlib.sha256(t.encode()).hexdigest()
    assert all(r["n_chars"] is not None for r in got)
    # of null ids and repeated ids with different texts, the text hash decides, which brute force does not know: numbers of lines left agree
    want = lines_left([r for r in rows if r[0] is not None and r[0] >= 20])
    only = spark.createDataFrame([r for r in rows if r[0] is not None and r[0] >= 20], "doc_id long, text string")
    assert Counter((r["doc_id"], r["text_sha256"]) for r in line_dedup.line_digests(only).collect()) == Counter((i, sha(t)) for (i, _), (t, _) in zip([r for r in rows if r[0] is not None and r[0] >= 20], want))
    assert sum(r["lines_in"] - r["lines_gone"] for r in got) == sum(len((t or "").split("\n")) for _, t in rows) - sum(n for _, n in lines_left(rows))


def test_many_near_lines(spark):
    """A large group of lines about the threshold, over few rows a block, against all pairs."""
    rng = random.Random(12)
    base = [rng.choice("abcdefghij klmnop") for _ in range(120)]
    rows = []
    for i in range(220):
        own = list(base)
        for at in rng.sample(range(120), 2):
            own[at] = rng.choice("xyz")
        rows.append((i, "".join(own)))
    want = lines_left(rows)
    assert 1 < sum(n == 0 for _, n in want) < 200
    before = clusters.SET_BLOCK
    clusters.SET_BLOCK = 16
    try:
        got = line_dedup.line_digests(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()
    finally:
        clusters.SET_BLOCK = before
    assert {r["doc_id"]: r["lines_gone"] for r in got} == {i: n for (i, _), (_, n) in zip(rows, want)}


def test_recall_of_the_bands(spark):
    """Pairs just above 0.8, alone in their component: nearly all are found."""
    rng = random.Random(13)
    docs, lines, n_docs, n_lines = [], [], 0, 0
    for i in range(300):
        words = [f"w{rng.randrange(10**6)}" for _ in range(120)]
        other = list(words)
        other[60] = "changed"
        other[rng.choice([20, 90])] = "also"
        docs += [(2 * i, " ".join(words)), (2 * i + 1, " ".join(other))]
        a, b = (near_dedup.shingle_set(t, 5) for _, t in docs[-2:])
        both = len(np.intersect1d(a, b))
        n_docs += 100 * both >= 80 * (len(a) + len(b) - both)
        line = "".join(rng.choice("abcdefghijklmnopqrstuvwxyz ") for _ in range(165))
        near = line[:70] + "#" + line[71:]
        near = near[:130] + "#" + near[131:]
        lines += [(2 * i, line), (2 * i + 1, near)]
        x, y = eights(line), eights(near)
        n_lines += 100 * len(x & y) >= 80 * len(x | y)
    assert n_docs > 250 and n_lines > 250
    found = near_dedup.near_groups(spark.createDataFrame(docs, "doc_id long, text string")).filter("doc_id <> component_id").count()
    assert found >= 0.999 * n_docs
    gone = line_dedup.line_digests(spark.createDataFrame(lines, "doc_id long, text string")).filter("lines_gone > 0").count()
    assert gone >= 0.99 * n_lines


PATTERNS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn(d):
    return sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(d))) % 10 == 0


def base_of(t):
    out = []
    for kind, p in PATTERNS.items():
        for m in re.finditer(p, t):
            d = re.sub("[^0-9]", "", m[0])
            ok = {"email": True, "ip": kind != "ip" or all(int(x) <= 255 for x in m[0].split(".")), "card": 16 <= len(d) <= 19 and luhn(d), "phone": 8 <= len(d) <= 15}[kind]
            if ok:
                out.append(f"{kind}:{m.start()}:{m.end()}")
    return out


def test_pii(spark, docs, none):
    rng = random.Random(3)
    odd = ["1.2.3.4", "5", "4111 1111 1111 1111", "+1 (389) 555-5010", "a@b.c_d@e.f", "1.2.3.4.5.6.7.8", "999.1.1.1.1", "@", "+", "--", " ", "😀", "é"]
    cases = [(i, "".join(rng.choice(odd) for _ in range(rng.randint(0, 9)))) for i in range(600)] + [(1000, "1" * 3000), (1001, "a" * 3000 + "@"), (1002, "+1" + "(" * 3000), (1003, None)]
    for rows, df in ((cases, spark.createDataFrame(cases, "doc_id long, text string")), (DOCS, docs)):
        got = Counter((r["doc_id"], r["base_sha256"], r["n_email"], r["n_ip"], r["n_card"], r["n_phone"]) for r in pii.span_digests(df).collect())
        want = Counter()
        for i, t in rows:
            base = base_of(t or "")
            n = Counter(b.split(":")[0] for b in base)
            want[(i, hashlib.sha256(",".join(base).encode()).hexdigest(), n["email"], n["ip"], n["card"], n["phone"])] += 1
        assert got == want
    assert pii.span_digests(none).count() == 0


def sanitised(rows):
    """For each row its spans and its clean text, from the definitions: all pairs of entities and terms over the distinct texts."""
    texts = sorted({t or "" for _, t in rows})
    entities, terms = {}, {}
    for t in texts:
        own = set()
        for b in base_of(t):
            kind, x, y = b.split(":")
            v = t[int(x) : int(y)]
            own.add((kind, v.lower() if kind == "email" else v if kind == "ip" else re.sub("[^0-9]", "", v)))
        entities[t] = own
        masked = re.sub(PATTERNS["email"], lambda m: " " * len(m[0]), t)
        terms[t] = [(m.start(), m.end(), m[0].lower()) for m in regex.finditer(r"\p{L}{4,}", masked)]
    n, c_e, c_t, c_et = len(texts), Counter(), Counter(), Counter()
    for t in texts:
        c_e.update(entities[t])
        words = {w for *_, w in terms[t]}
        c_t.update(words)
        c_et.update((e, w) for e in entities[t] for w in words)
    share = {(e, w): np.log(k * n / (c_e[e] * c_t[w])) / np.log(n / c_e[e]) for (e, w), k in c_et.items() if k >= pii.SUPPORT and c_e[e] < n}
    out = []
    for _, t in rows:
        t = t or ""
        spans = [(k, int(x), int(y)) for k, x, y in (b.split(":") for b in base_of(t))]
        for x, y, w in terms[t]:
            most = max((share.get((e, w), 0) for e in entities[t]), default=0)
            if most >= pii.GENERALISE:
                spans.append(("gone" if most >= pii.REMOVE else "term", x, y))
        clean, at = "", 0
        for kind, x, y in sorted(spans, key=lambda s: (s[1], -s[2])):
            if x >= at:
                clean, at = clean + t[at:x] + pii.TAGS[kind], y
        out.append((sorted(spans), clean + t[at:]))
    return out


def test_disclosing_terms(docs):
    want = sanitised(DOCS)
    assert sum(s[0] == "gone" for spans, _ in want for s in spans) >= 6
    got = Counter((r["doc_id"], tuple(sorted(r["spans"].split(","))) if r["spans"] else ()) for r in pii.span_digests(docs).collect())
    assert got == Counter((i, tuple(sorted(f"{k}:{x}:{y}" for k, x, y in spans))) for (i, _), (spans, _) in zip(DOCS, want))
    rows = pii.sanitise(docs).collect()
    assert {k: r["text"] for k, r in zip(numbered(rows), rows)} == {k: t for k, (_, t) in enumerate(want)}
    clean = {r["doc_id"]: r["text"] for r in rows}
    assert "[EMAIL]" in clean[200] and "[CARD]" in clean[200] and "Quasimodo" not in clean[200] and "@" not in clean[200]


def test_shares_of_all_pairs(spark):
    """Repeated texts, terms of every share, several entities a text: removed and generalised terms as the definitions say."""
    rng = random.Random(21)
    names = [f"{a}{b}" for a in ("alva", "bruno", "ciro", "dara") for b in ("mont", "field", "stein", "brook")]
    rows = []
    for i in range(260):
        who = rng.randrange(8)
        own = [names[who], rng.choice(names), rng.choice(["river", "stone", "Straße", "the", "post"])] + ([f"write to u{who}@tower.example.org"] if rng.random() < 0.85 else [])
        rng.shuffle(own)
        rows.append((i, " ".join(own) + (f" {i}" if rng.random() < 0.7 else "") + (" call +1 (389) 555-5010" if rng.random() < 0.1 else "")))
    want = sanitised(rows)
    kinds = Counter(s[0] for spans, _ in want for s in spans)
    assert kinds["gone"] > 5 and kinds["term"] > 5
    before, pii.BROADCAST_ROWS = pii.BROADCAST_ROWS, -1
    try:
        df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
        got = {r["doc_id"]: sorted(r["spans"].split(",")) if r["spans"] else [] for r in pii.span_digests(df).collect()}
    finally:
        pii.BROADCAST_ROWS = before
    assert got == {i: sorted(f"{k}:{x}:{y}" for k, x, y in spans) for (i, _), (spans, _) in zip(rows, want)}


def test_quality(spark, docs, none):
    rng = random.Random(5)
    good = [" ".join(rng.choice(["river", "stone", "cloud", "tree", "light", "house"]) for _ in range(40)) for _ in range(300)]
    rows = []
    for i, t in enumerate(good):
        grade = i % 3
        rows.append((i, t.upper() + "!!" if grade == 0 else t + " scum" if grade == 1 else t, grade))
    df = spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(g > 0), int(g == 1)) for i, _, g in rows if i < 200], "doc_id long, quality int, toxic int")
    held = [r for r in quality.rate(df, labels).collect() if r["doc_id"] >= 200]
    assert all(r["kept"] == (r["doc_id"] % 3 == 2) for r in held)
    assert all(1 >= r["p_clean_or_toxic"] >= r["p_clean"] >= 0 for r in held)
    left = quality.select_documents(df, labels)
    assert left.columns == df.columns and 90 <= left.count() <= 110
    assert quality.rate(docs, labels.filter("doc_id < 0")).count() == len(DOCS)
    own = spark.createDataFrame([(i, int(i % 2 == 0), 0) for i in range(300)], "doc_id long, quality int, toxic int")
    model = quality.fit(docs, own)
    edge = float(model.thresholds[-1])
    best = {k for k, (_, t) in enumerate(DOCS) if sum(float(model.weights[f]) for f in quality.features(t or "")) >= edge}
    assert set(numbered(quality.select_documents(docs, own).collect())) == best and 0 < len(best) < len(DOCS)
    few, grades = quality.rated_features(docs, quality.graded(own), most_bytes=400)
    assert 0 < sum(4 * len(f) for f in few) <= 400 and len(few) == len(grades) < 60
    assert quality.rate(none, labels).count() == 0


def test_ordinal_fit():
    """The gradients against differences of the loss, and the fit against a search over a grid of weights and thresholds."""
    rng = np.random.default_rng(3)
    kept = [np.flatnonzero(rng.random(6) < 0.5) for _ in range(80)]
    grades = np.array([min(2, int(0 in k) + int(3 in k) + int(rng.random() < 0.2)) for k in kept])
    problem = quality._Problem(kept, grades, 3)
    w, t = rng.standard_normal(6), np.array([-0.4, 0.7])
    _, gw, gt = problem.loss(w, t)
    for x, g in ((w, gw), (t, gt)):
        for i in range(len(x)):
            near = []
            for d in (1e-5, -1e-5):
                x[i] += d
                near.append(problem.loss(w, t)[0])
                x[i] -= d
            assert abs((near[0] - near[1]) / 2e-5 - g[i]) < 1e-6
    rows = [np.array([7]) if rng.random() < p else np.array([], int) for p in [0.2] * 100 + [0.5] * 100 + [0.9] * 100]
    grades = np.repeat([0, 1, 2], 100)
    model = quality.fit_ordinal(rows, grades, 3, bits=4, rounds=2000, penalty=0)
    one = quality._Problem([np.zeros(len(r), int) for r in rows], grades, 3)
    grid = np.linspace(-4, 4, 81)
    best = min((one.loss(np.array([a]), np.array([b, c]))[0], a, b, c) for a in grid for b in grid[::2] for c in grid[::2] if b < c)
    found = one.loss(model.weights[7:8].astype(float), model.thresholds)[0]
    assert found <= best[0] + 1e-4 and abs(model.weights[7] - best[1]) < 0.2


def test_packing(docs, none):
    tool = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    rows = packing.pack_documents(docs, _tokenizer_assets.path("byte_bpe_50k.json"), capacity=64).collect()
    want = Counter()
    for i, t in DOCS:
        ids = [*tool.encode(t or "", add_special_tokens=False).ids, 2]
        for k, (start, length) in enumerate(packing.cut(len(ids), 64)):
            want[(i, k, start, length, zlib.crc32(np.array(ids[start : start + length], "<u4").tobytes()))] += 1
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows) == want
    bins = defaultdict(list)
    for r in rows:
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for own in bins.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= 64
    total = sum(r["length"] for r in rows)
    assert len(bins) <= -(-total // 64) * 11 / 9 + 1
    assert packing.pack_documents(none, _tokenizer_assets.path("byte_bpe_50k.json")).count() == 0


def test_piece_codec(docs, none):
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    want = Counter()
    for i, t in DOCS:
        ids = sp.encode(t or "")
        want[(i, len(ids), sha(",".join(map(str, ids))), sha(sp.decode(ids)))] += 1
    assert Counter(map(tuple, piece_codec.encoding_digests(docs, path).collect())) == want
    assert piece_codec.encoding_digests(none, path).count() == 0


def test_vector_links(spark):
    rng = np.random.default_rng(8)
    centre = rng.standard_normal(16)
    rows = [(i, rng.standard_normal(16)) for i in range(150)]
    rows += [(200 + i, centre + 0.12 * rng.standard_normal(16)) for i in range(60)]
    rows += [(300 + i, rows[5][1]) for i in range(5)]
    data = [(i, [float(np.float32(x)) for x in v], i % 3, 1, 2) for i, v in rows]
    data += [(400, None, 0, 1, 2), (401, [0.0] * 16, 0, 1, 2), (402, [float("nan")] * 16, 0, 1, 2), (403, [None] + [1.0] * 15, 0, 1, 2), (404, [1.0, 2.0], 0, 1, 2), (404, [1.0, 2.0], 0, 1, 2), (405, [], 0, 1, 2)]
    df = spark.createDataFrame(data, "vec_id long, embedding array<float>, label int, item long, n long")
    good = [(k, np.array(v, float)) for k, (_, v, *_) in enumerate(data) if v and all(x is not None and np.isfinite(x) for x in v) and any(v)]
    g, degree = Groups(), Counter()
    for x, (a, u) in enumerate(good):
        for b, v in good[:x]:
            if len(u) == len(v) and u @ v / np.sqrt((u @ u) * (v @ v)) >= 0.9:
                g.link(a, b)
                degree[a] += 1
                degree[b] += 1
    want = Counter()
    for k, (i, *_) in enumerate(data):
        low = min(data[j][0] for j in range(len(data)) if g.find(j) == g.find(k))
        want[(i, degree[k], low, i == low)] += 1
    assert Counter(map(tuple, vector_links.linked_vectors(df).collect())) == want
    assert vector_links.linked_vectors(df.filter("vec_id < 0")).count() == 0


def test_components(spark):
    rng = random.Random(2)
    pairs = [(rng.randrange(200), rng.randrange(200)) for _ in range(120)] + [(1000 + i, 1001 + i) for i in range(60)]
    g = Groups()
    for a, b in pairs:
        g.link(a, b)
    got = {r["node"]: r["comp"] for r in clusters.components(spark.createDataFrame(pairs, "a long, b long"), "test").collect()}
    assert got == {n: g.find(n) for p in pairs if p[0] != p[1] for n in p}


def test_large_group_near_the_threshold(spark):
    """Many near copies whose pairs lie about the threshold: links are found in the last round too, and none is lost."""
    rng = random.Random(5)
    base = [f"w{i}" for i in range(200)]
    rows = []
    for i in range(150):
        cut = list(base)
        for at in rng.sample(range(200), 4):
            cut[at] = f"e{rng.randrange(3)}x{at // 8}"
        rows.append((i, " ".join(cut)))
    sets = [near_dedup.shingle_set(t, 4) for _, t in rows]
    groups = Groups()
    for i, a in enumerate(sets):
        for j in range(i):
            both = len(np.intersect1d(a, sets[j], assume_unique=True))
            if 100 * both >= 80 * (len(a) + len(sets[j]) - both):
                groups.link(i, j)
    want = {i: groups.find(i) for i in range(len(rows))}
    assert 1 < len(set(want.values())) < 150
    got = near_dedup.group_digests(spark.createDataFrame(rows, "doc_id long, text string").repartition(3))
    assert {r["doc_id"]: r["component_id"] for r in got.collect()} == want


def test_links_between_dense_groups(spark):
    rng = np.random.default_rng(4)
    a, side = np.linalg.qr(rng.standard_normal((32, 2)))[0].T
    b = 0.935 * a + np.sqrt(1 - 0.935**2) * side
    vectors = [c + 0.014 * rng.standard_normal(32) for c in (a, b) for _ in range(40)] + [*rng.standard_normal((100, 32))]
    rows = [(i, [float(np.float32(x)) for x in v]) for i, v in enumerate(vectors)]
    m = np.array([v for _, v in rows])
    m /= np.sqrt((m * m).sum(axis=1))[:, None]
    sims = m @ m.T
    assert 0.9 < sims[:40, 40:80].min() and sims[:40, 40:80].max() < min(sims[:40, :40].min(), sims[40:80, 40:80].min())
    want = Counter((i, int((sims[i] >= 0.9).sum()) - 1, 0 if i < 80 else i, i == 0 or i >= 80) for i in range(180))
    assert Counter(map(tuple, vector_links.linked_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).collect())) == want


def test_terms_of_a_shared_passage(spark):
    other = "river stone cloud tree light house bridge garden window paper"
    block = f"{other} Esmeralda reads her post at esme@tower.example.org {other}"
    rows = [(i, f"{i} first line\n{block}\nlast line {i}") for i in range(6)] + [(100 + i, f"{other} post reads line {i}") for i in range(60)]
    spans = {r["doc_id"]: r["spans"].split(",") for r in pii.span_digests(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, t in rows[:6]:
        at = t.index("Esmeralda")
        assert f"gone:{at}:{at + 9}" in spans[i]
    assert all(spans[i] == [""] for i, _ in rows[6:])


def test_terms_far_from_the_entity(spark):
    rng = random.Random(6)
    words = "river stone cloud tree light house bridge garden window paper".split()
    fill = lambda k: " ".join(rng.choice(words) for _ in range(k))
    rows = [(i, f"Esmeralda {fill(30)} Esmeralda wrote to esme@tower.example.org {fill(30)} Phoebus {fill(3)} ESMERALDA {i}") for i in range(5)] + [(100 + i, fill(60)) for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    spans = {r["doc_id"]: r["spans"].split(",") for r in pii.span_digests(df).collect()}
    clean = {r["doc_id"]: r["text"] for r in pii.sanitise(df).collect()}
    for i, t in rows[:5]:
        want = [f"gone:{m.start()}:{m.end()}" for m in re.finditer("(?i)esmeralda|phoebus", t)]
        assert len(want) == 4 and set(want) <= set(spans[i])
        assert "esmeralda" not in clean[i].lower() and "Phoebus" not in clean[i] and "[EMAIL]" in clean[i]
    assert all(spans[i] == [""] and clean[i] == t for i, t in rows[5:])
