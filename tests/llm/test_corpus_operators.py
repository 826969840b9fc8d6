import gc
import hashlib
import itertools
import math
import random
import re
import time
import tracemalloc
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from common_fixtures import HARD, SF, documents, given
from pyspark.sql import functions as F

from robust_spread.llm import components, jaccard_join, latent_leaks, ngram_quality, piece_nbest, repeat_removal
from robust_spread.llm.common import load, shared_folder


def rows(df):
    return [r.asDict() for r in df.collect()]


def near_copies(seed=1, groups=6, size=14):
    """Groups of near copies at all distances, a shared passage in many texts, and texts made of shared lines only."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    passage = [word() for _ in range(40)]
    lines = [[word() for _ in range(9)] for _ in range(8)]
    out = []
    for _ in range(groups):
        base = [word() for _ in range(rng.randint(6, 150))]
        for k in range(size):
            w = list(base)
            for _ in range(k % 5 * len(w) // 30):
                w[rng.randrange(len(w))] = word()
            out.append(" ".join(w if k % 3 else w[: max(5, len(w) - k)]))
    out += [" ".join([word() for _ in range(rng.randint(5, 60))] + passage + [word() for _ in range(rng.randint(0, 20))]) for _ in range(30)]
    out += [" ".join(w for i in rng.sample(range(8), 4) for w in lines[i]) for _ in range(25)]
    return out


# --- op2 -------------------------------------------------------------------------------------------------------------
def brute_repeats(docs, n=200):
    data = [(i, (t or "").encode()) for i, t in docs]
    count = Counter(b[k : k + n] for _, b in data for k in range(len(b) - n + 1))
    out = []
    for i, b in data:
        mark = bytearray(len(b))
        for k in range(len(b) - n + 1):
            if count[b[k : k + n]] > 1:
                mark[k : k + n] = b"\1" * n
        kept = bytes(x for x, m in zip(b, mark, strict=True) if not m)
        out.append((i, len(b), sum(mark), sum(1 for k, m in enumerate(mark) if m and not (k and mark[k - 1])), hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("segment", [2 << 20, 333])
def test_repeats_equal_brute_force(spark, monkeypatch, segment):
    monkeypatch.setattr(repeat_removal, "SEGMENT", segment)
    rng = random.Random(2)
    long = "".join(rng.choice("abcdé ") for _ in range(900))
    texts = [*HARD, *[t for _, t in given(spark)[:70]], long, "x" + long[100:500] + "y", long[:399], long[250:] + long[:260], "q" * 450, "é" * 230, long, "ab" * 101, long[:199], long[700:] + "zz" + long[700:]]
    monkeypatch.setattr(repeat_removal, "BUCKET_BYTES", 20_000)
    got = [tuple(r.values()) for r in rows(repeat_removal.remove_repeats(documents(spark, texts)))]
    assert sorted(got) == sorted(brute_repeats(list(enumerate(texts))))


def test_buckets_are_dealt_evenly(spark):
    names = [c.split()[0] for c in repeat_removal.STRETCHES.split(", ")]
    texts = [t for _, t in given(spark)]
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts)), pa.int64())] * 2 + [pa.array(texts)], ["id", "t", "text"])
    out = pa.Table.from_batches(repeat_removal._scan([batch], 16)).select(names).to_pylist()
    sizes = Counter()
    for r in out:
        if r["blob"] is not None:
            sizes[r["bucket"]] += len(repeat_removal._unpack(r["blob"])["g"])
    assert len(sizes) == 16 and max(sizes.values()) < 1.3 * sum(sizes.values()) / 16


def test_repeats_with_null_and_repeated_ids(spark):
    t = "".join(random.Random(4).choice("abcdefg") for _ in range(400))
    got = rows(repeat_removal.remove_repeats(documents(spark, [t, t, "p" + t[:250], None], [None, None, 3, 3])))
    assert sorted(r["n_removed"] for r in got) == [0, 250, 400, 400]
    assert rows(repeat_removal.remove_repeats(documents(spark, [t]).filter("false"))) == []


def test_refinement_equals_counting():
    rng = random.Random(9)
    texts = [bytes(rng.choice(b"ab") for _ in range(rng.randint(0, 120))) for _ in range(30)] + [b"a" * 60, b"ab" * 40]
    count = Counter(t[k : k + 23] for t in texts for k in range(len(t) - 22))
    for t, flags in zip(texts, repeat_removal.refine(texts, 23, 4), strict=True):
        assert flags.tolist() == [count[t[k : k + 23]] > 1 for k in range(max(0, len(t) - 22))]


# --- op4 -------------------------------------------------------------------------------------------------------------
def all_paths(p, word):
    out = []

    def go(at, score, ends):
        if at == len(word):
            out.append((score, tuple(ends)))
            return
        one = False
        for end in range(at + 1, min(len(word), at + p.longest) + 1):
            s = p.score.get(word[at:end])
            if s is not None:
                one = one or end == at + 1
                go(end, score + s, [*ends, end])
        if not one:
            go(at + 1, score + p.unknown, [*ends, at + 1])

    go(0, 0.0, [])
    return sorted(out, reverse=True)


def test_n_best_paths_are_the_best_of_all():
    p = piece_nbest.pieces("piece_bpe_32k.model")
    for w in ["▁hello", "▁abcde\x00", "▁日本é😀", "▁▁▁x", "\n", "▁x\x00y", "a" * 45]:
        if len(w) < 20:
            assert [x[0] for x in p.n_best(w, 7)] == [x[0] for x in all_paths(p, w)[:7]]
        two, first = p.n_best(w, 2), p.firsts([w])[0]
        assert first[0] == two[0][0] and (len(two) < 2 or first[1] == two[0][0] - two[1][0])


def test_n_best_of_long_words():
    """All paths of words of up to 12 characters; a long word takes memory in proportion."""
    p, rng = piece_nbest.pieces("piece_bpe_32k.model"), random.Random(1)
    for _ in range(150):
        w = "".join(rng.choice(["▁", ""])) + "".join(rng.choice("theraingoué中 s😀".replace(" ", "")) for _ in range(rng.randint(1, 12)))
        paths = [[(0.0, (0,))], *[[] for _ in w]]
        for at in range(1, len(w) + 1):
            paths[at] = [(x + s, (*c, at)) for k, s in p.edges(w, at) for x, c in paths[k]]
        want, got = sorted(paths[-1], key=lambda x: -x[0]), p.n_best(w, 6)
        assert len(got) == min(6, len(want)) == len({ids for _, ids in got})
        assert all(abs(x[0] - y[0]) < 1e-6 for x, y in zip(got, want, strict=False))
        assert p.firsts([w])[0][2] == got[0][1]
    tracemalloc.start()
    long = "".join(rng.choice("theraingou") for _ in range(200_000))
    got = p.n_best(long, 3)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 250 * len(long) and [p.decode(np.frombuffer(ids, p.kind)) for _, ids in got] == [long] * 3


def test_n_best_of_tied_paths(monkeypatch):
    """Equal scores: the path with the longer last piece first, from words and from texts alike."""
    p = piece_nbest.pieces("piece_bpe_32k.model")
    for name, value in (("score", {"a": -1.0, "b": -1.0, "ab": -2.0, "ba": -2.0, "aba": -3.0}), ("id", {"a": 1, "b": 2, "ab": 3, "ba": 4, "aba": 5})):
        monkeypatch.setattr(p, name, value)
    assert [np.frombuffer(ids, p.kind).tolist() for _, ids in p.n_best("aba", 9)] == [[5], [1, 4], [3, 1], [1, 2, 1]]


def test_n_best_of_texts_and_round_trip(spark):
    seg = piece_nbest.Segmenter("piece_bpe_32k.model")
    for t in ["the cat", "a\nb c", "x  y"]:
        assert [s for s, _ in seg([t], 6)[0]] == [s for s, _ in all_paths(seg.pieces, piece_nbest.marked(t))[:6]]
    texts = [*HARD, *[t for _, t in given(spark)[:40]], "▁a ▁"]
    got = {r["doc_id"]: r for r in rows(piece_nbest.segment(documents(spark, texts)))}
    for i, t in enumerate(texts):
        r = got[i]
        assert r["round_trip"] and r["nbest_scores"] == sorted(r["nbest_scores"], reverse=True) and r["score"] == r["nbest_scores"][0]
        assert len(set(r["nbest_crc32"])) == len(r["nbest_crc32"]) and (t or r["n_pieces"] == 0)
    paths = piece_nbest.encode(documents(spark, texts), n=3)
    back = {(r["doc_id"], r["rank"]): r["text"] for r in rows(piece_nbest.decode(paths))}
    assert all(v == (texts[k[0]] or "").replace("▁", " ") for k, v in back.items())
    assert rows(piece_nbest.segment(documents(spark, ["a"]).filter("false"))) == []


# --- op7 -------------------------------------------------------------------------------------------------------------
def test_planted_passages_are_found_and_others_left(spark):
    docs, bench = given(spark), rows(load(spark, SF, "benchmark").select("item_id", "text"))
    rng = random.Random(1)
    clean = [(i, t) for i, t in docs][:80]
    planted, want = [], set()
    for k, b in enumerate(bench[:12]):
        w = b["text"].split()
        text = clean[k][1].split()
        if k % 3 == 1:
            w = [x.upper() for x in w]
        if k % 3 == 2:  # a paraphrase: words dropped and put in
            w = [x for j, x in enumerate(w) if j % 9 != 4]
            w.insert(len(w) // 2, "inserted")
        planted.append((10_000 + k, " ".join(text[:30] + w + text[30:60])))
        want.add((10_000 + k, b["item_id"]))
    df = documents(spark, [t for _, t in clean + planted] + [None, "", " "], [i for i, _ in clean + planted] + [90001, 90002, None])
    got = {(r["doc_id"], r["item_id"]) for r in rows(latent_leaks.find_leaks(df, load(spark, SF, "benchmark")))}
    assert want <= got
    flat = lambda t: " " + re.sub(r"[^0-9a-zà-ÿ]+", " ", t.lower()) + " "
    held = {(i, b["item_id"]) for i, t in clean for b in bench if flat(b["text"]).strip() in flat(t)}
    assert {x for x in got if x[0] < 10_000} <= held | {x for x in got if x in held} and held <= got
    del rng


def reworded(w, kind, rng):
    """A paraphrase that keeps nine words in ten or so, and one in four."""
    w, new = list(w), lambda: "zq" + "".join(rng.choice("abcdefgh") for _ in range(5))
    if kind == "dropped":
        return [x for x in w if rng.random() > 0.12]
    if kind == "inserted":
        return [y for x in w for y in ([x, new()] if rng.random() < 0.2 else [x])]
    if kind == "swapped":
        for k in range(0, len(w) - 1, 11):
            w[k], w[k + 1] = w[k + 1], w[k]
        return w
    if kind == "ends":
        return [new() for _ in w[: len(w) // 12]] + w[len(w) // 12 : -1] + [new()]
    if kind == "middle":
        low = len(w) // 2
        return w[:low] + [new() for _ in range(len(w) // 8)] + w[low + len(w) // 8 :]
    if kind == "gaps":
        return [y for k, x in enumerate(w) for y in ([x] if k % 4 else [x, new()])]
    return w


def test_recall_of_the_cosine_search_against_all_windows(spark, monkeypatch):
    """Leaks found among all windows and pieces, whatever their cosine, are found by the search nine times in ten at least."""
    rng, docs = random.Random(11), [t for _, t in given(spark) if len(t.split()) > 60]
    bench = [(r["item_id"], r["text"]) for r in rows(load(spark, SF, "benchmark").select("item_id", "text"))]
    long = " ".join(w for _, t in bench[:12] for w in t.split())  # an item of some hundred words
    bench.append((10**6, long))
    texts = []
    for k, (_, item) in enumerate(bench * 3):
        for kind in ("exact", "dropped", "inserted", "swapped", "ends", "middle", "gaps"):
            w, at = docs[(7 * k + len(texts)) % len(docs)].split(), rng.randrange(40)
            texts.append(" ".join(w[:at] + reworded(item.split(), kind, rng) + w[at : at + 60]))
    inner = long.split()
    texts.append(" ".join(docs[0].split()[:50] + inner[len(inner) // 14 :] + docs[1].split()[:50]))
    df = spark.createDataFrame(list(enumerate([t for _, t in given(spark)] + texts)), "doc_id long, text string")
    weighted = latent_leaks.prepare(df, shared_folder(spark, "t"))
    items = latent_leaks.Items(bench, weighted)

    def found():
        out = set()
        for low in range(0, len(texts), 50):
            some = [t.encode() for t in texts[low : low + 50]]
            data, at = np.frombuffer(b"".join(some), np.uint8), np.cumsum([0, *map(len, some)])
            out |= {(low + x[0], x[1]) for x in latent_leaks.leaks_of(*latent_leaks.word_ids(data, at), weighted, items)}
        return out

    got = found()
    monkeypatch.setattr(latent_leaks, "COSINE", -2.0)
    monkeypatch.setattr(latent_leaks, "SHARE", -1.0)
    want = found()
    print("recall", len(got & want), len(want), len(texts))
    assert len(want) > 0.6 * len(texts) and got <= want and len(got) >= 0.95 * len(want)
    assert (len(texts) - 1, len(bench) - 1) in got


def test_subsequence_length_equals_the_table():
    rng = random.Random(5)
    for _ in range(40):
        a, b = ([rng.randint(0, 6) for _ in range(rng.randint(1, 25))] for _ in range(2))
        words = {k: f"w{k}" for k in range(7)}
        item = latent_leaks.Items([(1, " ".join(words[x] for x in a))], np.ones((latent_leaks.DIM, 2), np.float32))
        data = np.frombuffer(" ".join(words[x] for x in b).encode(), np.uint8)
        h = latent_leaks.word_ids(data, np.array([0, len(data)]))[1]
        t = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, j in itertools.product(range(len(a)), range(len(b))):
            t[i + 1][j + 1] = t[i][j] + 1 if a[i] == b[j] else max(t[i][j + 1], t[i + 1][j])
        assert item.lcs(0, h.tolist()) == t[-1][-1]


def test_leaks_without_rows(spark):
    none = documents(spark, ["a b c"]).filter("false")
    assert rows(latent_leaks.find_leaks(none, load(spark, SF, "benchmark"))) == []
    assert rows(latent_leaks.find_leaks(documents(spark, ["a b c"]), load(spark, SF, "benchmark").filter("false"))) == []


def brute_leaks(docs, items):
    """Every window of every text: longest common subsequence with the words around it, and the answer's words."""
    out = set()
    for d, text in docs:
        w = text.lower().split()
        for at in range(0, len(w), latent_leaks.STEP):
            for i, item in items:
                a = item.lower().split()
                n = len(a)
                b = w[max(0, at - n) : at + latent_leaks.PIECE + n]
                if len(set(a) & set(b)) >= 0.5 * len(set(a)) and sum(x in b for x in a[-5:]) >= 0.6 * len(a[-5:]):
                    row = [0] * (len(b) + 1)
                    for x in a:
                        new = [0]
                        for k, v in enumerate(b):
                            new.append(row[k] + 1 if x == v else max(row[k + 1], new[k]))
                        row = new
                    if row[-1] >= 0.8 * n:
                        out.add((d, i))
    return out


def test_short_items_equal_brute_force(spark):
    rng = random.Random(5)
    words = [f"w{k}" for k in range(400)]
    items = [(n * 10 + k, " ".join(rng.choice(words) for _ in range(n))) for n in range(3, 16) for k in range(2)] + [(1, "w1 w1 w1 w1 w2 w1 w1 w1 w1 w3")]
    texts = []
    for _, item in items:
        for cut in (0, 1):
            a, body = item.split(), [rng.choice(words) for _ in range(rng.randint(10, 80))]
            if cut:
                a.pop(rng.randrange(len(a)))
            at = rng.randint(0, len(body))
            texts.append(" ".join(body[:at] + a + body[at:]))
    benchmark = spark.createDataFrame(items, "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]) for r in rows(latent_leaks.find_leaks(documents(spark, texts), benchmark))}
    assert got == brute_leaks(list(enumerate(texts)), items) and all((2 * k, i) in got for k, (i, _) in enumerate(items))


def test_passes_have_few_tasks_however_the_texts_are_dealt(spark, monkeypatch):
    summed, tasks = latent_leaks._summed, []
    monkeypatch.setattr(latent_leaks, "_summed", lambda parts, *a: tasks.append(parts.rdd.getNumPartitions()) or summed(parts, *a))
    df = documents(spark, [f"some words of text {i}" for i in range(90)]).repartition(90)
    assert latent_leaks.prepare(df, shared_folder(spark, "t")).any()
    assert len(tasks) == 3 and max(tasks) <= latent_leaks.PASS_TASKS * spark.sparkContext.defaultParallelism


def test_basis_is_fitted_on_all_windows(spark, monkeypatch):
    monkeypatch.setattr(latent_leaks, "WARM", 24)
    rng = random.Random(6)
    texts = [" ".join(f"t{k % 8}x{rng.randrange(6)}" for _ in range(60)) for k in range(64)]
    df = documents(spark, texts)
    idf, total = latent_leaks.idf_of(df, shared_folder(spark, "t"))
    assert total == 64
    weighted = latent_leaks.basis(df, idf, total, shared_folder(spark, "t"))
    latent = weighted[:, : latent_leaks.RANK] / np.where(idf == 0, 1, idf)[:, None]
    x = []
    for t in texts:
        data = np.frombuffer(t.encode(), np.uint8)
        ids = latent_leaks.word_ids(data, np.array([0, len(data)]))[0]
        for at in range(0, len(ids), latent_leaks.PIECE):
            v = np.bincount(ids[at : at + latent_leaks.PIECE], minlength=latent_leaks.DIM) * idf
            x.append(v / np.linalg.norm(v))
    x = np.array(x)
    most = (np.linalg.svd(x, compute_uv=False)[: latent_leaks.RANK] ** 2).sum()
    assert ((x @ latent) ** 2).sum() > 0.9 * most


# --- op9 -------------------------------------------------------------------------------------------------------------
def kneser_ney(texts):
    """p(window) of an interpolated modified Kneser-Ney model over bytes, by dictionaries and recursion over orders."""
    order = ngram_quality.ORDER
    counts = [Counter() for _ in range(order + 1)]
    for t in filter(None, texts):
        s = b"\n" * (order - 1) + t.encode()
        counts[order].update(s[k - order + 1 : k + 1] for k in range(order - 1, len(s)))
    for n in range(order - 1, 0, -1):
        counts[n].update(g[1:] for g in counts[n + 1])

    def disc(n):
        k = Counter(counts[n].values())
        if not k[1] or not k[2]:
            return (0.5, 0.5, 0.5)
        y = k[1] / (k[1] + 2 * k[2])
        d = (1 - 2 * y * k[2] / k[1], 2 - 3 * y * k[3] / k[2], 3 - 4 * y * k[4] / k[3] if k[3] else 0.0)
        return tuple(min(max(x, 0.05), c - 0.05) for c, x in zip((1, 2, 3), d, strict=True))

    ds = {n: disc(n) for n in range(1, order + 1)}
    cut = lambda n, c: ds[n][min(c, 3) - 1]
    followers = {}
    for n in range(1, order + 1):
        for g, c in counts[n].items():
            total, mass = followers.get(g[:-1], (0, 0))
            followers[g[:-1]] = (total + c, mass + cut(n, c))

    def p(g):
        n = len(g)
        lower = 1 / 256 if n == 1 else p(g[1:])
        if g[:-1] not in followers:
            return lower
        (total, mass), c = followers[g[:-1]], counts[n][g]
        return (max(c - cut(n, c), 0) if c else 0) / total + mass / total * lower

    return p


def perplexity_by_hand(p, text):
    s = b"\n" * (ngram_quality.ORDER - 1) + text.encode()
    n = ngram_quality.ORDER
    cost = [-math.log(p(s[k - n + 1 : k + 1])) for k in range(n - 1, len(s))]
    return math.exp(sum(cost) / len(cost))


@pytest.mark.parametrize("most", [1 << 20, 60, 0])
def test_perplexities_equal_a_dictionary_form(spark, monkeypatch, most):
    """However few n-grams are sent to tasks, the others are found in their shards."""
    monkeypatch.setattr(ngram_quality, "MOST_SENT", most)
    texts = ["abab abc", "ab ba.\nabc", "Abc 12", None, "", "été abab ab abc. abab abc"]
    folder = shared_folder(spark, "t")
    orders = ngram_quality.train(documents(spark, texts), folder)
    model, others = ngram_quality.shared_out(orders, folder)
    assert bool(others) == (most < 100) and (most or len(model) < 257)
    asked = ["abab abc", "cab\nab", "x", "", None, "ab" * 40, "Abc 12 été abab", "\n\nab", "abc. abab abq"]
    docs = documents(spark, asked).withColumn("lang", F.lit("en"))
    got = {r.doc.doc_id: r.perplexity for r in ngram_quality.score(docs, model, others, folder, ["doc_id"]).collect()}
    p = kneser_ney(texts)
    assert len(got) == len(asked) and got[3] is None and got[4] is None
    for i, t in enumerate(asked):
        if t:
            assert abs(got[i] / perplexity_by_hand(p, t) - 1) < 1e-5, t
    for h in (b"ababa", b"\n\n\n\n\n", b"zzzzz", b"zzzab"):
        assert abs(sum(p(h + bytes([w])) for w in range(256)) - 1) < 1e-9


def test_windows_do_not_cross_texts(monkeypatch):
    monkeypatch.setattr(ngram_quality, "BATCH_BYTES", 4)
    texts = [b"abcdefghijk", b"", b"x", b"yz", b"0123456789"]
    data, at = np.frombuffer(b"".join(texts), np.uint8), np.cumsum([0, *map(len, texts)])
    want = [int.from_bytes((b"\n" * 5 + t)[k : k + 6], "big") for t in texts for k in range(len(t))]
    for step in (1, 3, 8, 100):
        got = [ngram_quality.windows(data, at, low, min(len(data), low + step)) for low in range(0, len(data), step)]
        assert np.concatenate(got).tolist() == want


def test_query_columns_equal_brute_force(spark):
    """Perplexity, threshold and decision of every row of the small table, from the labels on."""
    got = {r["doc_id"]: r for r in rows(ngram_quality.op9_ngram_quality(spark, SF))}
    docs = {r.doc_id: r for r in load(spark, SF, "documents").collect()}
    held = {r.doc_id for r in load(spark, SF, "labels").select("doc_id").filter(F.pmod(F.xxhash64("doc_id", F.lit(1)), F.lit(5)) == 0).collect()}
    trusted = {r.doc_id for r in load(spark, SF, "labels").collect() if r.quality == 1 and not r.toxic}
    p = kneser_ney([docs[i].text for i in trusted - held])
    short = [i for i, r in docs.items() if r.text and len(r.text) < 1500]
    for i in short[:60]:
        assert abs(got[i]["perplexity"] / perplexity_by_hand(p, docs[i].text) - 1) < 1e-4
    known = [i for i in trusted & held if docs.get(i) and docs[i].text]
    tail = lambda x: sorted(x)[math.ceil(ngram_quality.QUANTILE * len(x)) - 1]
    middle = lambda x: sorted(x)[math.ceil(0.5 * len(x)) - 1]
    by = {}
    for i in known:
        by.setdefault(docs[i].lang, []).append(got[i]["perplexity"])
    ratio = tail([got[i]["perplexity"] / middle(by[docs[i].lang]) for i in known])
    of_all = tail([got[i]["perplexity"] for i in known])
    for i, r in got.items():
        x = by.get(docs[i].lang)
        limit = ngram_quality.limit_of(len(x), middle(x), tail(x), ratio) if x else of_all
        assert abs(r["threshold"] / limit - 1) < 1e-9 and r["kept"] == (r["perplexity"] is None or r["perplexity"] <= limit)


def test_classifier_on_held_out_labels(spark):
    """Fitted on labels of even ids, judged on the odd ones."""
    d = "/root/testdata/sf0.01"
    labels = load(spark, d, "labels")
    got = {r["doc_id"]: r["kept"] for r in rows(ngram_quality.classify(load(spark, d, "documents"), labels.filter("doc_id % 2 = 0")))}
    held = [(r.quality, got[r.doc_id]) for r in labels.filter("doc_id % 2 = 1 AND toxic = 0").collect()]
    good, bad = [k for q, k in held if q == 1], [k for q, k in held if q == 0]
    assert sum(good) / len(good) > 0.95 and sum(bad) / len(bad) < 0.3


def test_classifier_edges(spark):
    docs = documents(spark, [*HARD, "a" * 300]).withColumn("lang", F.lit(None).cast("string")).withColumn("nll", F.lit(1))
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    got = rows(ngram_quality.classify(docs, none))
    assert len(got) == len(HARD) + 1 and all(r["kept"] for r in got)
    some = spark.createDataFrame([(k, 1, 0 if k % 2 else None) for k in range(4, len(HARD)) if k not in (6, 8)] + [(None, 1, 0)], "doc_id long, quality int, toxic int")
    got = {r["doc_id"]: r for r in rows(ngram_quality.classify(docs, some))}
    assert got[15]["kept"] and got[0]["perplexity"] is None and got[0]["kept"]
    assert rows(ngram_quality.classify(docs.filter("false"), some)) == []


def test_all_trusted_texts_count(spark, monkeypatch):
    monkeypatch.setattr(ngram_quality, "MOST_TRUSTED", 3, raising=False)
    labels = spark.createDataFrame([(k, 1, 0) for k in range(40)] + [(7, 1, 0), (50, 0, 0), (51, 1, 1), (None, 1, 0)], "doc_id long, quality int, toxic int")
    assert sorted(r["doc_id"] for r in rows(ngram_quality.trusted_ids(labels))) == list(range(40))
    folder = shared_folder(spark, "t")
    ngram_quality.classify(documents(spark, [f"text {k} of some words" for k in range(40)]).withColumn("lang", F.lit("en")), labels, folder)
    fitted = [k for k in range(40) if (k,) in {(r["doc_id"],) for r in rows(spark.read.parquet(f"{folder}/trusted").filter("NOT held"))}]
    n = sum(len(f"text {k} of some words") for k in fitted)
    assert 20 < len(fitted) < 40 and spark.read.parquet(f"{folder}/counts").agg(F.sum("c")).first()[0] == n


def test_threshold_has_one_rule_at_every_size():
    at = [ngram_quality.limit_of(n, 4.0, 6.0, 1.2) for n in (1, 2, 50, 199, 200, 201, 10_000_000)]
    assert at == sorted(at) and at[0] < 4.0 * 1.21 and abs(at[-1] - 6.0) < 1e-3
    assert max(b / a for a, b in zip(at[3:5], at[4:6], strict=True)) < 1.001


# --- op10 ------------------------------------------------------------------------------------------------------------
def brute_components(docs):
    sets, parent = {}, {}
    for i, t in docs:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
        parent[i] = i

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(sets, 2):
        both = len(sets[a] & sets[b])
        if both and 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
            x, y = sorted((find(a), find(b)))
            parent[y] = x
    return {i: (len(s), find(i)) for i, s in sets.items()}


@pytest.mark.parametrize("case", ["given", "near", "frequent"])
def test_components_equal_brute_force(spark, monkeypatch, case):
    texts = [*HARD, *([t for _, t in given(spark)] if case == "given" else near_copies(3 if case == "near" else 4, size=24))]
    if case == "frequent":  # every shared shingle counts as frequent, every group as large, many small buckets
        for name, value in (("LEAST_FREQUENT", 2), ("SINGLES", 1), ("LARGE", 2), ("BUCKET_ROWS", 300), ("FLUSH_ROWS", 500), ("ROUNDS", 1)):
            monkeypatch.setattr(jaccard_join, name, value)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in rows(jaccard_join.near_duplicates(documents(spark, texts)))}
    assert got == brute_components(list(enumerate(texts)))


def test_l_prefixes_share_l_shingles():
    rng = random.Random(8)
    for _ in range(300):
        n = rng.randint(1, 60)
        f = np.sort(np.array([rng.choice((0, 0, 0, 20, 500)) for _ in range(n)]))
        p, l = jaccard_join.prefix_and_l(n, f)
        need = -(-75 * n // 100)
        assert 1 <= l <= need and p == n - need + l <= n


def test_components_edges(spark):
    got = rows(jaccard_join.near_duplicates(documents(spark, ["a b c d e f", "a b c d e f", None, " ", "a b c d e f"], [5, None, 7, None, 3])))
    assert sorted((str(r["doc_id"]), r["n_shingles"], str(r["component_id"])) for r in got) == [("3", 2, "3"), ("5", 2, "3"), ("7", 0, "7"), ("None", 0, "None"), ("None", 2, "3")]
    assert rows(jaccard_join.near_duplicates(documents(spark, ["a"]).filter("false"))) == []


def test_shuffle_files_go_after_each_written_table_of_a_round(spark, monkeypatch):
    done = []
    write, drop = jaccard_join.written, jaccard_join.drop_shuffle_files
    monkeypatch.setattr(jaccard_join, "written", lambda df, folder, name: done.append(name) or write(df, folder, name))
    monkeypatch.setattr(jaccard_join, "drop_shuffle_files", lambda s: done.append("drop") or drop(s))
    monkeypatch.setattr(jaccard_join, "ROUNDS", 1)
    words = [f"w{i}" for i in range(60)]
    assert len(rows(jaccard_join.near_duplicates(documents(spark, [" ".join(words), " ".join([*words, "x"]), "a b c"])))) == 3
    for name in ("pairs0", "links0", "mixed", "rest", "pairs1"):
        assert done[done.index(name) + 1] == "drop"


def test_near_dedup_shrinks_heaps_before_each_pass_of_python(spark, monkeypatch):
    done = []
    write, shrink = jaccard_join.written, jaccard_join.shrink_heaps
    monkeypatch.setattr(jaccard_join, "written", lambda df, folder, name: done.append(name) or write(df, folder, name))
    monkeypatch.setattr(jaccard_join, "shrink_heaps", lambda s: done.append("shrink") or shrink(s))
    words = [f"w{i}" for i in range(60)]
    found = rows(jaccard_join.near_duplicates(documents(spark, [" ".join(words), " ".join([*words, "x"]), "a b c"])))
    assert len({r["component_id"] for r in found}) == 2
    for name in ("scan", "groups", "sets0", "links0"):
        assert done[done.index(name) - 1] == "shrink"


def test_driver_gives_back_what_it_has_freed_outside_its_heap(spark):
    from robust_spread.llm.common import drop_shuffle_files

    jvm = spark.sparkContext._jvm
    pid = jvm.java.lang.ProcessHandle.current().pid()

    def resident():
        with open(f"/proc/{pid}/status") as f:
            return int(re.search(r"RssAnon:\s+(\d+)", f.read())[1]) // 1024

    buffers = [jvm.java.nio.ByteBuffer.allocateDirect(96 << 10) for _ in range(1500)]
    held = buffers[::20]  # they keep the memory from shrinking at its end
    del buffers
    for _ in range(3):
        gc.collect()
        jvm.System.gc()
        time.sleep(0.5)
    before = resident()
    drop_shuffle_files(spark)
    assert resident() < before - 60 and len(held) == 75


def test_near_dedup_stage_keeps_one_row_per_component(spark):
    copy, other = "a b c d e f g h", "q r s t u v w"
    docs = documents(spark, [copy, copy, other, other, copy + " i", None, " ", "", "k l m n o p", "z y x w v"], [None, None, None, 4, None, None, 9, 9, 5, 5])
    got = sorted((str(r["doc_id"]), str(r["text"])) for r in rows(jaccard_join.stage(spark, docs, SF)))
    kept = [x for x in got if x[1] in (copy, copy + " i")]
    assert len(kept) == 1 and [x for x in got if x not in kept] == [("4", other), ("5", "k l m n o p"), ("5", "z y x w v"), ("9", ""), ("9", " "), ("None", "None")]


def test_merging_components(spark):
    labels = spark.createDataFrame([(i, i) for i in range(40)], "node long, comp long")
    links = spark.createDataFrame([(i, i + 1) for i in range(0, 18)] + [(30, 25), (25, 39)], "a long, b long")
    got = {r["node"]: r["comp"] for r in rows(components.merge_components(labels, links, shared_folder(spark, "t"), "m"))}
    assert got == {i: 0 if i <= 18 else 25 if i in (25, 30, 39) else i for i in range(40)}


# --- pipeline --------------------------------------------------------------------------------------------------------
def test_pipeline_stages_on_odd_and_empty_tables(spark):
    """Nulls in every column, empty and repeated rows, ties and columns with names that stages use inside."""
    import corpus_pipeline

    item = load(spark, SF, "benchmark").first().text
    texts = [*HARD, item, item, None, "x" * 40_000, " ".join(["word"] * 3000)]
    data = [(None if k % 7 == 3 else k // 2, t, [None, "en", "de"][k % 3], None, k, k, k, "k") for k, t in enumerate(texts)]
    docs = spark.createDataFrame(data, "doc_id long, text string, lang string, source string, row long, g long, _key long, cls string").repartition(3)
    for name, stage in corpus_pipeline.STAGES:
        assert rows(stage(spark, docs.filter("false"), SF)) == [], name
        got = stage(spark, docs, SF)
        if name == "segmentation":
            assert got.count() == docs.count()
            continue
        assert got.columns == docs.columns
        kept = {str(r) for r in got.collect()}
        assert kept <= {str(r) for r in docs.collect()} and kept
        if name == "decontamination":
            assert not any(r.text == item for r in got.collect()) and got.filter("text IS NULL").count() == docs.filter("text IS NULL").count()


def test_pipeline_stages_begin_on_small_heaps(spark, monkeypatch):
    import corpus_pipeline
    from robust_spread.llm.common import shrink_heaps

    beans = spark.sparkContext._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans
    old = lambda: sum(b.getCollectionCount() for b in beans() if "Old" in b.getName() or "MarkSweep" in b.getName())
    before = old()
    shrink_heaps(spark)
    assert old() > before

    class Shrunk(Exception):
        pass

    def shrunk(_):
        raise Shrunk

    monkeypatch.setattr(corpus_pipeline, "shrink_heaps", shrunk)
    for _, stage in corpus_pipeline.STAGES:
        with pytest.raises(Shrunk):
            stage(spark, None, "")


def test_pipeline_stages_take_effect(spark):
    import corpus_pipeline

    docs = load(spark, SF, "documents")
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        before = docs
        docs = stage(spark, docs, SF).cache()
        kept[name] = {r.doc_id: r.text for r in docs.collect()} if name != "segmentation" else None
        if name != "segmentation":
            assert docs.schema.simpleString() == before.schema.simpleString()
    norm = Counter(re.sub(r"[\x20\x09-\x0D]", "", t) for t in kept["exact_dedup"].values())
    assert max(norm.values()) == 1 and set(kept["exact_dedup"]) <= set(kept["quality"])
    near = brute_components(list(kept["exact_dedup"].items()))
    groups = defaultdict(list)
    for i, (n, c) in near.items():
        groups[c if n else ("own", i)].append(i)
    assert set(kept["near_dedup"]) == {min(g) for g in groups.values()}
    assert set(kept["decontamination"]) <= set(kept["near_dedup"]) and docs.count() == len(kept["decontamination"])
    flat = lambda t: " " + re.sub(r"[^0-9a-zà-ÿ]+", " ", t.lower()) + " "
    items = [flat(b["text"]) for b in rows(load(spark, SF, "benchmark").select("text"))]
    assert not [i for i, t in kept["decontamination"].items() for b in items if b in flat(t)]
