import random

import numpy as np
from mixscan import _tokenizer_assets
import pytest
import sentencepiece

from mixscan.llm.packing import ByteBpe, TightestFit, cut, plan_bins
from mixscan.llm.piece_codec import PieceCodec

MODEL = _tokenizer_assets.path("piece_bpe_32k.model")


@pytest.fixture(scope="module")
def codec():
    with open(MODEL, "rb") as f:
        return PieceCodec(f.read())


def texts(alphabet, n, longest, seed=1):
    rng = random.Random(seed)
    return ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, longest))) for _ in range(n)]


def test_pieces_equal_the_library(codec):
    sp = sentencepiece.SentencePieceProcessor(model_file=MODEL)
    cases = texts("abcde  ▁\t\né中文😀'sthe\x00\xa0ñß0123.,|", 3000, 50) + texts("ab thern on", 1000, 80, 2)
    cases += [" " * k for k in range(40)] + [" " * k + "a" + " " * k for k in range(20)] + ["", "x" * 5000, "lo " * 3000]
    for t in cases:
        ids, back = codec.encode(t)
        own = np.frombuffer(ids, "<i4").tolist()
        assert own == sp.encode(t)
        assert back == sp.decode(own) == codec.decode(own)


def test_backtracking_equals_merging(codec):
    for t in texts("abcdeinrst", 500, 30, 3):
        if t:
            assert codec.backtracked("▁" + t) == codec.merged("▁" + t)


def test_byte_ids_equal_the_library():
    with open(_tokenizer_assets.path("byte_bpe_50k.json"), encoding="utf-8") as f:
        tool = ByteBpe(f.read())
    latin = "".join(map(chr, range(1, 0x250)))
    for t in texts(latin, 1500, 40) + texts("ab 's't  \n\t\xa0\x85\x1c1²é'", 2000, 30) + texts("aé中😀 \n", 500, 20) + ["", "<|endoftext|> a", "\n \n x"]:
        assert np.frombuffer(tool.encode(t), "<u4").tolist() == tool.tool.encode(t, add_special_tokens=False).ids


def best_fit_decreasing(lengths, capacity):
    """Item by item: the fullest bin that still fits."""
    bins = []
    for n in sorted(lengths, reverse=True):
        fits = [b for b in bins if capacity - sum(b) >= n]
        if fits:
            min(fits, key=lambda b: capacity - sum(b)).append(n)
        else:
            bins.append([n])
    return sorted(sum(b) for b in bins)  # which of equally full bins is taken does not change how full the bins are


@pytest.mark.parametrize("seed", range(6))
def test_histogram_packing_equals_item_by_item(seed):
    rng = random.Random(seed)
    lengths = [rng.randint(1, 60 if seed % 2 else 25) for _ in range(150)]
    rows, n = plan_bins({x: lengths.count(x) for x in set(lengths)}, 60)
    got = [[] for _ in range(n)]
    places = [[] for _ in range(n)]
    for length in set(lengths):
        own = sorted(r for r in rows if r[0] == length)
        for rank in range(lengths.count(length)):
            _, low, first, offset, each = max((r for r in own if r[1] <= rank), key=lambda r: r[1])
            b, k = divmod(rank - low, each)
            got[first + b].append(length)
            places[first + b].append((offset + k * length, length))
    assert sorted(sum(b) for b in got) == best_fit_decreasing(lengths, 60)
    for p in places:
        at = 0
        for offset, length in sorted(p):
            assert offset == at
            at += length
        assert at <= 60


def test_tightest_fit():
    tree, held = TightestFit(100), set()
    rng = random.Random(4)
    for _ in range(500):
        at = rng.randint(0, 100)
        if at in held:
            held.remove(at)
            tree.add(at, -1)
        else:
            held.add(at)
            tree.add(at, 1)
        size = rng.randint(0, 100)
        assert tree.at_least(size) == min((h for h in held if h >= size), default=None)


def test_cuts():
    assert cut(1, 4) == [(0, 1)] and cut(4, 4) == [(0, 4)] and cut(5, 4) == [(0, 1), (1, 4)] and cut(8, 4) == [(0, 4), (4, 4)]
