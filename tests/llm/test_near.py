import random

import numpy as np
import pytest

from pacedjoin.llm import minhash, vectors
from pacedjoin.llm.components import components, roots


def brute(n, links):
    label = list(range(n))

    def top(x):
        while label[x] != x:
            x = label[x]
        return x

    for a, b in links:
        a, b = top(a), top(b)
        label[max(a, b)] = min(a, b)
    return [top(i) for i in range(n)]


@pytest.mark.parametrize("bound", [0, 1 << 20])
def test_components(spark, bound):
    rng = random.Random(3)
    links = [(i, i + 1) for i in range(0, 60)] + [(rng.randrange(100, 160), rng.randrange(100, 160)) for _ in range(40)] + [(200, x) for x in range(201, 240)]
    df = spark.createDataFrame([(b, a) for a, b in links], "a long, b long")
    got = {r["node"]: r["component"] for r in components(df, bound).collect()}
    want = brute(300, links)
    assert all(want[n] == c for n, c in got.items()) and set(got) == {x for a, b in links if a != b for x in (a, b)}
    assert components(spark.createDataFrame([], "a long, b long"), bound).count() == 0
    nodes, root = roots(np.array([5, 3]), np.array([3, 1]))
    assert root.tolist() == [1, 1, 1] and nodes.tolist() == [1, 3, 5]


def shingles(t):
    w = (t or "").split()
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def test_documents(spark):
    rng = random.Random(7)
    word = lambda: "w" + str(rng.randrange(400))
    texts = [None, "", "  ", "a b", "A B", "a c"]
    base = [word() for _ in range(120)]
    for k in range(80):  # a loose group: many pairs just above or below the border
        t = list(base)
        for _ in range(rng.randrange(0, 4)):
            t[rng.randrange(120)] = word()
        texts.append(" ".join(t))
    texts += [" ".join(word() for _ in range(rng.randrange(1, 60))) for _ in range(60)]
    texts += texts[-20:] + ["hot copy of six words here"] * 50
    rows = [(i, t, None) for i, t in enumerate(texts)] + [(None, "hot copy of six words here", 1), (9, texts[9], 2)]
    df = spark.createDataFrame(rows, "doc_id long, text string, component_id int")
    got = minhash.near_duplicates(df, block=16).collect()
    sets = [shingles((t or "").lower()) for t in texts]
    links = [(i, j) for i in range(len(sets)) for j in range(i) if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 85 * len(sets[i] | sets[j])]
    want = brute(len(texts), links)
    assert len(got) == len(rows)
    for r in got:
        if r["doc_id"] is None:
            assert r["kept"] and r["component_id"] is None
        else:
            assert (r["component_id"], r["n_shingles"]) == (want[r["doc_id"]], len(sets[r["doc_id"]]))
            assert r["kept"] == (r["doc_id"] == r["component_id"])
    stay = minhash.one_of_each(df).collect()
    assert sorted(r["doc_id"] for r in stay if r["doc_id"] is not None) == sorted(set(want))
    assert minhash.near_duplicates(df.limit(0)).count() == 0


def test_rows_that_repeat_an_id(spark):
    hot, own = "hot copy of six words here", "quite another text with words of its own"
    rows = [(1, hot, "a"), (2, hot, "b"), (2, own, "c"), (3, own, "d"), (4, "x y", "e"), (4, "x y", "f"), (5, None, "g"), (5, None, "h"), (None, hot, "i")]
    stay = minhash.one_of_each(spark.createDataFrame(rows, "doc_id long, text string, __may string"))
    assert sorted((r["doc_id"] or 0, r["text"] or "") for r in stay.collect()) == [(0, hot), (1, hot), (2, own), (4, "x y"), (5, "")]
    assert stay.columns == ["doc_id", "text", "__may"]


def test_bayes_table():
    steps = minhash.Scheme().least_matches()
    assert [n for n, _ in steps] == [20, 40, 60, 80, 100, 120] and all(0 < m < n for n, m in steps)


@pytest.mark.parametrize(("tile", "size"), [(4096, 16), (16, 16), (16, 40)])
def test_vectors(spark, tile, size):
    rng = np.random.default_rng(2)
    x = rng.normal(size=(120, size))
    near = x[:40] + rng.normal(size=(40, size)) * 0.25
    rows = [v.astype(np.float32).tolist() for v in [*x, *near, *x[:10], *(x[5:6] * np.ones((30, 1)) + rng.normal(size=(30, size)) * 0.05)]]
    odd = [None, [], [0.0] * size, [float("nan")] + [1.0] * (size - 1), [float("inf")] * size, [None] + [1.0] * (size - 1), [1.0] * (size + 1)]
    n = len(rows)
    df = spark.createDataFrame([(i, v, 1) for i, v in enumerate(rows + odd)] + [(None, rows[0], 1)], "vec_id long, embedding array<float>, n_links int")
    got = {r["vec_id"]: r for r in vectors.near_duplicates(df, tile=tile).collect()}
    u = np.array(rows, np.float64)
    u /= np.linalg.norm(u, axis=1, keepdims=True)
    hit = u @ u.T >= 0.95
    want = brute(n + len(odd), [(i, j) for i in range(n) for j in range(i) if hit[i, j]])
    assert len(got) == n + len(odd) + 1
    for i in range(n):
        assert (got[i]["n_links"], got[i]["component_id"]) == (hit[i].sum() - 1, want[i])
    for i in range(n, n + len(odd)):
        assert (got[i]["n_links"], got[i]["component_id"], got[i]["kept"]) == (0, i, True)
    assert got[None]["n_links"] == 0 and got[None]["kept"]
    assert vectors.near_duplicates(df.limit(0)).count() == 0


def test_vectors_of_every_length(spark):
    rows = [[1.0, 2.0, 3.0], [1.0, 2.0, 3.01], [3.0, -2.0, 0.0], [0.5, 1.0], [0.5, 1.0], [1.0, 2.01], [-1.0, 2.0, 0.0, 1.0]]
    df = spark.createDataFrame(list(enumerate(rows)), "vec_id long, embedding array<float>")
    got = {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in vectors.near_duplicates(df).collect()}
    assert got == {0: (1, 0, True), 1: (1, 0, False), 2: (0, 2, True), 3: (2, 3, True), 4: (2, 3, False), 5: (2, 3, False), 6: (0, 6, True)}
