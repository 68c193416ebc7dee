import random
import zlib

import numpy as np
from pacedjoin import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from pacedjoin.llm.packing import best_fit, pack, plan, swapped

PATH = _tokenizer_assets.path("word_bpe_49k.json")


def check(rows, capacity):
    seq = {}
    for r in rows:
        seq.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in seq.values():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= capacity
    return len(seq)


@pytest.mark.parametrize("seed", range(6))
def test_plans_place_every_piece_once(seed):
    rng = random.Random(seed)
    cap = 64
    hist = {n: rng.randint(1, 40) for n in rng.sample(range(1, cap + 1), 20)}
    kinds = swapped(best_fit(hist, cap), cap)
    total = {n: 0 for n in hist}
    for kind, c in kinds.items():
        assert sum(a * m for a, m in kind) <= cap
        for a, m in kind:
            total[a] += m * c
    assert total == hist
    assert sum(kinds.values()) <= sum(best_fit(hist, cap).values())
    rows = plan(hist, cap)
    assert all(rows[:-1, 0] <= rows[1:, 0])


def test_swaps_empty_a_sequence():
    # 6+3 and 5+4 and 2 leave three sequences of 10; exchanging makes 6+4 and 5+3+2.
    kinds = {((6, 1), (3, 1)): 1, ((5, 1), (4, 1)): 1, ((2, 1),): 1}
    from collections import Counter

    assert sum(swapped(Counter(kinds), 10).values()) == 2


def test_whole_table(spark):
    rng = random.Random(1)
    texts = ["", None, "It's  A\ttest.", "don't 12 日本語 x", "naïve Straße ÉCOLE İx \x1c q'sdon't", "w" * 500, " ".join(rng.choice(["lorem", "ipsum", "dolor,", "x1y2"]) for _ in range(3000)), "same", "same"]
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)] + [(7, "same", "x"), (None, "no id", None)], "doc_id long, text string, sequence_id string")
    rows = pack(df, PATH, capacity=256).collect()
    assert check(rows, 256) == -(-sum(r["length"] for r in rows) // 256)
    tk = Tokenizer.from_file(PATH)
    for i, t in enumerate(texts):
        ids = np.array(tk.encode(t or "", add_special_tokens=False).ids + [1], "<u4")
        mine = sorted((r for r in rows if r["doc_id"] == i), key=lambda r: (r["piece"], r["sequence_id"]))
        if i == 7:
            mine = mine[:1]
        assert [(r["start"], r["length"], r["ids_crc32"]) for r in mine] == [(at, len(ids[at : at + 256]), zlib.crc32(ids[at : at + 256].tobytes())) for at in range(0, len(ids), 256)]
    assert sum(r["doc_id"] == 7 for r in rows) == 2 and sum(r["doc_id"] is None for r in rows) == 1


def test_empty(spark):
    assert pack(spark.createDataFrame([], "doc_id long, text string"), PATH).count() == 0
