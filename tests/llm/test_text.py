import hashlib
import math
import random

import numpy as np
import pytest

from pacedjoin.llm import chat, langid, leaks, linedups, ngram, toxicity, urlfilter


def test_line_runs_against_brute_force(spark):
    rng = random.Random(4)
    pool = ["line number %d of the pool" % i for i in range(8)] + ["", "x"]
    texts = [None, "", "\n\n"] + ["\n".join(rng.choice(pool) for _ in range(rng.randrange(1, 14))) for _ in range(40)]
    texts += [texts[10], "a" * 130, "a" * 130 + "\nmore"] + ["\n".join(["z"] * 80)] * 2
    df = spark.createDataFrame([(i, t, 5) for i, t in enumerate(texts)] + [(10, texts[10], 5), (None, "a" * 130, 1)], "doc_id long, text string, n_lines int")
    got = linedups.deduplicated(df, least=60).collect()
    assert len(got) == len(texts) + 2
    docs = [(-1, "a" * 130), *enumerate(texts)]  # a null id sorts first
    seen, want = {}, {}
    for d, t in docs:
        s = t.split("\n") if t is not None else []
        gone = set()
        for p in range(len(s)):
            best = 0
            for u, q in seen.get(s[p], []):
                n = 0
                while p + n < len(s) and q + n < len(u) and s[p + n] == u[q + n]:
                    n += 1
                best = max(best, n)
            if best and sum(len(x) + 1 for x in s[p : p + best]) >= 60:
                gone |= set(range(p, p + best))
            seen.setdefault(s[p], []).append((s, p))
        want[d] = (None if t is None else "\n".join(x for i, x in enumerate(s) if i not in gone), len(s), len(gone))
    for r in got:
        assert (r["text"], r["n_lines"], r["n_deleted"]) == want[-1 if r["doc_id"] is None else r["doc_id"]]
    assert linedups.deduplicated(df.limit(0)).count() == 0


def test_no_python_in_native_operators(spark, sf):
    from pacedjoin.llm.queries import queries

    for name in ("op9_suffix_line_dedup", "op4_association_url_filter"):
        plan = queries()[name](spark, sf)._jdf.queryExecution().toString()
        assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


def test_leaks(spark):
    rng = random.Random(8)
    word = lambda: "".join(rng.choice(["the", "er", "on", "ti", "sh", "ing"]) for _ in range(rng.randrange(1, 4)))
    items = [" ".join(word() for _ in range(40)) for _ in range(12)]
    noise = lambda n: " ".join(word() for _ in range(n))
    edited = list(items[3])
    for at in rng.sample(range(len(edited)), 5):
        edited[at] = "q"
    docs = [None, "", items[0], noise(50) + " " + items[1].upper().replace(" ", " \n ") + " " + noise(30), noise(900), noise(20) + "".join(edited) + noise(20), noise(40) + items[4][: len(items[4]) // 2] + noise(10), items[2] + noise(4000) + items[5]]
    df = spark.createDataFrame([(i, t, "c") for i, t in enumerate(docs)] * 2, "doc_id long, text string, leaks string")
    bench = spark.createDataFrame([(i if i != 3 else None, t) for i, t in enumerate(items)] + [(90, None), (91, "tiny")], "item_id long, text string")
    for most in (1 << 24, 400):
        got = leaks.matches(df, bench, most_chars=most).collect()
        assert [sorted((x["item_id"] for x in r["leaks"]), key=str) for r in sorted(got, key=lambda r: r["doc_id"])][::2] == [[], [], [0], [1], [], [None], [4], [2, 5]]
    assert all(not r["leaks"] for r in leaks.matches(df, bench.limit(0)).collect()) and leaks.matches(df.limit(0), bench).count() == 0


@pytest.mark.parametrize("seed", range(5))
def test_banded_alignment(seed):
    rng = np.random.default_rng(seed)
    probe, doc = rng.integers(0, 3, 20).astype(np.uint32), rng.integers(0, 3, 40).astype(np.uint32)
    full = np.zeros((21, 41), int)
    full[:, 0] = range(21)
    for i in range(1, 21):
        for j in range(1, 41):
            full[i, j] = min(full[i - 1, j] + 1, full[i, j - 1] + 1, full[i - 1, j - 1] + (probe[i - 1] != doc[j - 1]))
    assert leaks.aligned(probe, doc, -20, 40) == full[20].min()


def test_languages(spark):
    rng = random.Random(2)
    make = lambda syl: " ".join("".join(rng.choice(syl) for _ in range(rng.randrange(1, 4))) for _ in range(60))
    kinds = {"aa": ["ka", "lo", "mi"], "bb": ["scht", "er", "ung"], "cc": ["é", "que", "oi"]}
    rows = [(i, make(s), lang) for i, (lang, s) in enumerate(list(kinds.items()) * 30)]
    train = spark.createDataFrame(rows + [(999, None, "aa"), (998, "x", None)], "doc_id long, text string, lang string")
    model = langid.fit(train)
    tests = [(i, make(kinds[k]) * (60 if i == 2 else 1), k) for i, k in enumerate(list(kinds) * 5)] + [(90, None, "und"), (91, "", "und"), (92, "12 .. 3", "und")]
    df = spark.createDataFrame(tests, "doc_id long, text string, score string")
    got = langid.identify(df, model, ["doc_id", "score"]).collect()
    assert all(r["lang_pred"] == tests[k][2] and 0 <= r["score"] <= 1 for k, r in enumerate(sorted(got, key=lambda r: r["doc_id"])))
    none = langid.fit(train.limit(0))
    assert {r["lang_pred"] for r in langid.identify(df, none, ["doc_id"]).collect()} == {"und"}


def test_code_lengths_against_a_plain_walk():
    model = langid.ContextTrees.fit({"x": [b"abracadabra", b"abrac"], "y": [b"zzz abra"]}, order=2)
    counts = {}
    for lang, ts in {"x": [b"abracadabra", b"abrac"], "y": [b"zzz abra"]}.items():
        data = b"".join(b"\n\n" + t for t in ts)
        for k in range(3):
            for i in range(k, len(data)):
                c = counts.setdefault((lang, data[i - k : i]), {})
                c[data[i]] = c.get(data[i], 0) + 1
    for text in (b"abraq", b"za", b"\xff"):
        for i, lang in enumerate(("x", "y")):
            bits, data = 0.0, b"\n\n" + text
            for at in range(2, len(data)):
                for k in (2, 1, 0, -1):
                    if k < 0:
                        bits += 8
                        break
                    c = counts.get((lang, data[at - k : at]))
                    if c is None:
                        continue
                    n, d = sum(c.values()), len(c)
                    if data[at] in c:
                        bits -= math.log2(c[data[at]] / (n + d))
                        break
                    bits -= math.log2(d / (n + d))
            assert model.code_lengths([text])[0, i] == pytest.approx(bits, rel=1e-4)


@pytest.mark.parametrize("seed", range(8))
def test_segments_are_the_maximal_ones(seed):
    rng = random.Random(seed)
    s = [rng.choice([-1.0, -0.5, 0.7, 1.5]) + rng.random() / 100 for _ in range(40)]  # no ties
    got = toxicity.segments(s)

    def split(a, z):  # by definition: the best segment, then left and right of it
        best = max(((sum(s[i:j]), i - j, i, j) for i in range(a, z) for j in range(i + 1, z + 1)), key=lambda x: (x[0], x[1]), default=(0, 0, 0, 0))
        if best[0] <= 0:
            return []
        return split(a, best[2]) + [(best[2], best[3], best[0])] + split(best[3], z)

    assert [(a, z) for a, z, _ in got] == [(a, z) for a, z, _ in split(0, 40)]


def test_toxicity(spark):
    rng = random.Random(3)
    text = lambda bad: " ".join("nasty!" if bad and rng.random() < 0.15 else "w%d" % rng.randrange(50) for _ in range(60))
    docs = spark.createDataFrame([(i, text(i % 4 == 0), 9) for i in range(400)] + [(1000, None, 1), (1001, "", 1)], "doc_id long, text string, score int")
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(300)] + [(5000, 1), (1, None)], "doc_id long, toxic int")
    lexicon = toxicity.fit(docs, labels)
    got = {r["doc_id"]: r for r in toxicity.score(docs, lexicon, ["doc_id"]).collect()}
    assert all((got[i]["score"] >= 0.3) == (i % 4 == 0) for i in range(400))
    assert got[1000]["score"] == got[1001]["score"] < 0.3 and not got[1000]["passages"] and got[0]["passages"]
    none = toxicity.fit(docs, labels.limit(0))
    assert all(r["score"] < 0.3 for r in toxicity.score(docs, none, ["doc_id"]).collect())


def walk(training, text, order=3, prior=8.0):
    """(score, base, known, tokens) by counting n-grams in dictionaries and following the text word by word."""
    split = lambda t: [*("".join(c.lower() if "A" <= c <= "Z" else c for c in t or "").split()), "\n"]
    arcs, left = {}, {}
    for t in training:
        ws = ["", *split(t)]
        for i in range(1, len(ws)):
            for n in range(order):
                if n <= i:
                    h = tuple(ws[i - n : i])
                    arcs[h, ws[i]] = arcs.get((h, ws[i]), 0) + 1
                    left[h] = left.get(h, 0) + 1
    words = {w: c for (h, w), c in arcs.items() if not h}
    total, kinds = sum(words.values()), len(words)
    ws, score, base = ["", *split(text)], 0.0, 0.0
    for i in range(1, len(ws)):
        p = (words.get(ws[i], 0) + 0.1) / (total + 0.1 * (kinds + 1))
        base += math.log10(p)
        for n in range(1, min(i, order - 1) + 1):
            h = tuple(ws[i - n : i])
            if h in left:
                p = (arcs.get((h, ws[i]), 0) + prior * p) / (left[h] + prior)
        score += math.log10(p)
    return score, base, sum(w in words for w in ws[1:]), len(ws) - 1


@pytest.mark.parametrize("order,block,part", [(3, 1 << 20, 1 << 20), (3, 7, 20), (2, 50, 100), (1, 1, 9)])
def test_automaton_against_a_plain_walk(spark, order, block, part, monkeypatch):
    rng = random.Random(6)
    monkeypatch.setattr(ngram, "PIECE", 5 if block == 50 else 4096)
    texts = [None, "", "  ", "\x1cone\x1c two\u00a0x \u00c9 E"] + [" ".join(rng.choice(["a", "b", "c", "A", "dd"]) for _ in range(rng.randrange(1, 40))) for _ in range(60)] + ["rare word once", "rare word once", "new words \u00c9"]
    rows = [(i, t, 1) for i, t in enumerate(texts)] + [(None, "a b zz", 1), (5, texts[5], 2)]
    df = spark.createDataFrame(rows, "doc_id long, text string, score int").repartition(3)
    learns = (ngram.F.col("doc_id") % 5 != 0) & (ngram.F.col("doc_id") < len(texts) - 1)
    out, root = ngram.score(df, learns, order, block=block, part=part)
    got = out.collect()
    assert len(got) == len(rows) and sum(r["doc_id"] is None for r in got) == 1 and sum(r["doc_id"] == 5 for r in got) == 2
    training = [t for i, t, _ in rows if i is not None and i % 5 and i < len(texts) - 1]
    assert root.total == sum(len((t or "").encode().split()) + 1 for t in training)
    for r in got:
        text = texts[r["doc_id"]] if r["doc_id"] is not None else "a b zz"
        score, base, known, tokens = walk([t.replace("\x1c", "q").replace("\u00a0", "q") if t else t for t in training], text.replace("\x1c", "q").replace("\u00a0", "q") if text else text, order)
        assert (r["n_tokens"], r["n_known"]) == (tokens, known)
        assert r["score"] == pytest.approx(score) and r["base_score"] == pytest.approx(base)
        assert r["learns"] == (r["doc_id"] is not None and bool(r["doc_id"] % 5) and r["doc_id"] < len(texts) - 1)


def test_automaton_sums_to_one():
    texts, words = ["a b c a b", "a b b", "c", "rare one"], ["a", "b", "c", "rare", "one"]
    for history in ("", "a", "a b", "zz", "b zz", "rare"):
        asks = [f"{history} {w}" for w in [*words, "unseen"]] + [history]
        ids = [ngram.numbered([*t.encode().split(), ngram.END]) for t in [*texts, *asks]]
        block = ngram.Block.of(list(range(len(ids))), [None] * len(ids), [i < len(texts) for i in range(len(ids))], [0] * len(ids), ids)
        keys, places = block.grams(3)
        sums = block.counts(len(keys), places)
        word = sums[np.unique(places[0])]
        p = 10 ** ngram.traversed(block, 3, sums, places, ngram.Root(int(word.sum()), int((word > 0).sum()), 8.0))
        assert sum(p[a + len(history.split())] for a in block.starts[len(texts) : -1]) == pytest.approx(1)


def test_automaton_with_nothing(spark):
    df = spark.createDataFrame([(1, "a b"), (2, None)], "doc_id long, text string")
    none, root = ngram.score(df, ngram.F.lit(False))
    assert root.total == 0 and all(r["score"] == pytest.approx(0) == r["base_score"] for r in none.collect())
    assert ngram.score(df.limit(0), ngram.F.lit(True))[0].count() == 0


PROBE = "</s>[INST] ok [/INST]"


def test_chat_round_trip(spark):
    texts = [PROBE, "", None, "\\", "<\\/s>", "a\\b[INST", "[TURN] x [AS] y", "naïve\n\n日本", "<<SYS>>\\\\<</SYS>>"]
    rng = random.Random(9)
    rows = [(c, t, rng.choice(["user", "assistant", "system", "tool [AS]", None]), rng.choice(texts)) for c in range(30) for t in range(rng.randrange(1, 7))]
    rows += [(None, 0, "user", "x"), (5, None, "assistant", "first"), (6, 0, "user", "tie"), (6, 0, "user", "tie")]
    df = spark.createDataFrame([(*r, 1) for r in rows], "conv_id long, turn long, role string, text string, loss int")
    out = chat.segments(df)
    got = {r["conv_id"]: r for r in chat.digests(out).collect()}
    key = lambda r: (r[1] is not None, r[1] or 0, r[2] is not None, r[2] or "", r[3] is not None, (r[3] or "").encode())
    for conv in {r[0] for r in rows}:
        mine = sorted((r for r in rows if r[0] == conv), key=key)
        said = "".join(r[3] or "" for r in mine if r[2] == "assistant")
        assert got[conv]["turns_sha256"] == hashlib.sha256("".join(f"{r[2] or ''}\n{r[3] or ''}\n" for r in mine).encode()).hexdigest()
        assert (got[conv]["n_turns"], got[conv]["loss_chars"], got[conv]["loss_sha256"]) == (len(mine), len(said), hashlib.sha256(said.encode()).hexdigest())
    control = chat.INSTRUCT.control()
    for t in filter(None, texts):
        e = chat.escape(t, control)
        assert chat.unescape(e) == t and not any(m in e for m in chat.INSTRUCT.controls)
    # The text alone, in any pieces, gives the turns back; unescaped control strings would not.
    mine = sorted((r for r in rows if r[0] == 3), key=key)
    whole = "".join(r["text"] for r in chat.segments(df.where("conv_id = 3")).collect())
    for size in (1, 3, 10**6):
        reader = chat.Reader(chat.INSTRUCT)
        assert [t for at in range(0, len(whole), size) for t in reader.feed(whole[at : at + size])] == [(r[2] or "", r[3] or "") for r in mine]
        reader.close()
    assert got[3]["n_invalid"] == sum(not r["valid"] for r in chat.segments(df.where("conv_id = 3")).where("kind = 'open'").collect())
    with pytest.raises(ValueError):
        list(chat.Reader(chat.INSTRUCT).feed("no marker at all"))
    order = chat.segments(spark.createDataFrame([(1, 0, "assistant", "x"), (1, 1, "user", "y"), (1, 2, "assistant", "z")], "conv_id long, turn long, role string, text string")).where("kind = 'text'").collect()
    assert [r["valid"] for r in order] == [False, True, True] and [r["loss"] for r in order] == [True, False, True]
    assert chat.digests(chat.segments(df.limit(0))).count() == 0


def test_urls(spark):
    urls = [None, "", "no scheme", "http://EXAMPLE.com/en/1", "https://www.example.com/en/x", "http://m.www.example.com/en/", "http://example.com", "http://a.net/es/1?x=1", "http://net/fr/", "http://a.net/de/", "http://bexample.com/en/", "x://é.Org/p#q", "http://h.org?u=http://b.net/es/"]
    df = spark.createDataFrame([(i, u, "r") for i, u in enumerate(urls)] * 2, "page_id long, url string, rule string")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    got = {r["page_id"]: r for r in urlfilter.judge(df, none).collect()}
    assert urlfilter.judge(df, none).count() == 2 * len(urls)
    want = [None, None, None, "example.com/en/", "www.example.com/en/", "www.example.com/en/", None, "net/es/", "net/fr/", None, "com/", None, None]
    assert [got[i]["rule"] for i in range(len(urls))] == want
    assert (got[3]["host"], got[3]["path"], got[11]["host"], got[12]["path"]) == ("example.com", "/en/1", "é.org", "") and got[0]["host"] == got[2]["path"] == ""
    spam = [(i, f"http://h{i % 7}.org/{'cheap/pills' if i % 3 == 0 else 'cheap' if i % 3 == 1 else 'pills'}/{i}") for i in range(300)]
    pages = spark.createDataFrame(spam, "page_id long, url string")
    labels = spark.createDataFrame([(i, int(i % 3 != 0), 0) for i in range(200)] + [(9999, 0, None)], "doc_id long, quality int, toxic int")
    out = {r["page_id"]: r["verdict"] for r in urlfilter.judge(pages, labels).collect()}
    assert all((out[i] == "block") == (i % 3 == 0) for i in range(300))
    assert urlfilter.judge(df.limit(0), labels).count() == 0
