"""Brute force, round trips, held-out accuracy and odd rows for every operator."""

import collections
import hashlib
import itertools
import math
import os
import random
import re
import time
import tracemalloc
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from leakscope.llm import base, decontaminate, htmltext, langmodel, licenses, mixing, near, pii, quality, revisits, sharding

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def rows_of(docs):
    return [(r["doc_id"], r["text"], r["source"]) for r in docs.collect()]


def test_words_are_found_and_hashed_alike():
    texts = ["A b\tc\n\x0bd", None, "", "  ", "é É a", "x" * 5000 + " y"]
    (part,) = base.text_parts(pa.array(texts))
    w = base.find_words(part)
    want = [WORD.findall((t or "").translate(LOWER)) for t in texts]
    assert w.counts.tolist() == list(map(len, want))
    assert w.hashes.tolist() == [base.hash_word(x) for t in want for x in t]
    assert base.hash_word("é") != base.hash_word("É") and base.hash_word("A") == base.hash_word("a")


def test_sharding_moves_rows_only_into_the_new_shard(docs):
    got = sharding.shard(docs).collect()
    assert len(got) == docs.count()
    assert all(r["_grown_shard"] in (r["_shard"], 8) for r in got)
    for s in range(8):
        slots = sorted(r["_slot"] for r in got if r["_shard"] == s)
        assert slots == list(range(len(slots)))
    assert all(r["_crc"] == zlib.crc32((r["text"] or "").encode()) for r in got)


def test_sharding_follows_weights_and_confines_movement(spark):
    keys = spark.range(4000).select(F.col("id").cast("string").alias("k"))
    tree = sharding.layout()
    heavier = [sharding.Shard(s.region, s.rack, s.shard, 3.0 if s.shard == 0 else s.weight) for s in tree]
    got = keys.select(sharding.place(F.col("k"), tree).alias("a"), sharding.place(F.col("k"), heavier).alias("b")).collect()
    share = collections.Counter(r["b"] for r in got)[0] / len(got)
    assert 0.24 < share < 0.36
    assert all(r["a"] == r["b"] or r["b"] in (0, 1, 2, 3) for r in got)  # only into shard 0's region


def test_shingle_join_equals_brute_force(docs):
    got = near.near_duplicates(docs.select("doc_id", "text").where("doc_id is not null")).collect()
    sets = {}
    for i, t, _ in rows_of(docs):
        w = WORD.findall((t or "").translate(LOWER))
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    up = {i: i for i in sets}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    ids = [i for i in sets if i is not None]
    for a in ids:
        for b in ids:
            both = len(sets[a] & sets[b])
            if a < b and sets[a] and 100 * both >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((root(a), root(b)))
                up[y] = x
    assert {(r["doc_id"], r["n_shingles"], r["component_id"]) for r in got} == {(i, len(sets[i]), root(i)) for i in ids}
    assert len(got) == docs.where("doc_id is not null").count()
    every = [i for i, _, _ in rows_of(docs) if i is not None]  # repeated rows count
    linked = lambda a, b: bool(sets[a]) and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b])
    assert {(r["doc_id"], r["n_links"]) for r in got} == {(i, max(0, sum(linked(i, j) for j in every) - 1)) for i in ids}
    name = {frozenset(sets[i]): i for i in sorted(ids, reverse=True)}
    pairs = near.linked_pairs(docs.select("doc_id", "text").where("doc_id is not null")).collect()
    assert {(r["class_a"], r["class_b"]) for r in pairs} == {(a, b) for a in name.values() for b in name.values() if a < b and linked(a, b)} and len(pairs) == len({(r["class_a"], r["class_b"]) for r in pairs})


def test_links_in_large_components(spark, monkeypatch):
    r = random.Random(3)
    base_words = [f"w{i}" for i in range(90)]
    rows = []
    for i in range(70):
        w = list(base_words)
        for _ in range(r.randint(0, 3)):
            w[r.randrange(len(w))] = f"x{r.randrange(5)}"
        rows.append((i, " ".join(w[: r.randint(70, 90)])))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    monkeypatch.setattr(near, "GROUP", 6)  # blocks of few classes
    sets = {i: {tuple(t.split()[k : k + 5]) for k in range(len(t.split()) - 4)} for i, t in rows}
    want = {i: sum(100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j]) for j in sets) - 1 for i in sets}
    assert {r["doc_id"]: r["n_links"] for r in near.near_duplicates(df).collect()} == want and max(want.values()) > 20


@pytest.mark.parametrize("size", [1, 3, 7, 40, 300, 2000])
def test_linked_sets_always_share_an_entry(size):
    r = np.random.default_rng(size)
    levels = np.zeros(1 << near.CELL_BITS, np.uint8)
    shapes = near.allocate(np.ones(1 << near.CELL_BITS), {near.band_of(size): 10})
    for _ in range(30):
        a = np.unique(r.integers(0, 2**64, size, dtype=np.uint64))
        drop = r.integers(0, size // 8 + 1)
        b = np.unique(np.concatenate([a[drop:], r.integers(0, 2**64, int(r.integers(0, size // 8 + 1)), dtype=np.uint64)]))
        both = len(np.intersect1d(a, b))
        if 100 * both < 75 * (len(a) + len(b) - both):
            continue
        bits = [np.frombuffer(near.parity(x), np.uint8) for x in (a, b)]
        least = min(map(len, bits))
        assert np.bitwise_count(near.fold(bits[0], least) ^ near.fold(bits[1], least)).sum() <= len(a) + len(b) - 2 * both
        one, two = ({(k, x) for k, h in near.partitions_of(len(s)) for x in near.entries(s, k, h, shapes[k], levels).tolist()} for s in (a, b))
        assert one & two


def test_mixing_targets_and_bounds(docs):
    rows, slots, plan = mixing.mix_sources(docs.select("doc_id", "source", "text"), block=8)
    got = rows.collect()
    assert len(got) == docs.count() and all(r["taken"] <= 3 * r["size"] for r in got)
    assert all(r["size"] == len(WORD.findall(t or "")) for r in got for i, t, _ in rows_of(docs) if i == r["doc_id"] and i is not None)
    p = plan.collect()
    assert math.isclose(sum(r["target"] for r in p), sum(r["size"] for r in got), rel_tol=1e-9)
    assert all(r["target"] <= 3 * r["source_size"] + 1e-9 for r in p)
    for r in p:
        taken = sum(x["taken"] for x in got if x["source"] == r["source"])
        assert abs(taken - r["target"]) <= 0.1 * r["target"] + 40
    again = mixing.mix_sources(docs.select("doc_id", "source", "text"), block=8)[0].collect()
    assert sorted(map(str, got)) == sorted(map(str, again))


def test_mixing_targets_equal_resharing_step_by_step(spark):
    r = random.Random(7)
    for case in range(6):
        sizes = [r.choice((0, 1, 5, 40, 900, 10**6)) for _ in range(r.randint(1, 9))]
        names = [*[f"s{i:02d}" for i in range(len(sizes) - 1)], None]
        got = {x["source"]: x["target"] for x in mixing.targets(spark.createDataFrame(list(zip(names, sizes, strict=True)), "source string, source_size long")).collect()}
        weight = [mixing.WEIGHTS[i % 3] for i in range(len(sizes))]
        want, free_, rest = [0.0] * len(sizes), set(range(len(sizes))), float(sum(sizes))
        while free_:
            share = {i: rest * weight[i] / sum(weight[j] for j in free_) for i in free_}
            over = {i for i in free_ if share[i] > 3 * sizes[i]}
            if not over:
                for i in free_:
                    want[i] = share[i]
                break
            for i in over:
                want[i] = 3.0 * sizes[i]
                rest -= want[i]
            free_ -= over
        assert all(math.isclose(got[n], w, rel_tol=1e-9, abs_tol=1e-6) for n, w in zip(names, want, strict=True)), (case, sizes)


def test_permutation_is_one():
    for n in (1, 2, 5, 64, 1000):
        assert sorted(mixing.permuted(np.arange(n), np.full(n, n), np.full(n, 7, np.uint64)).tolist()) == list(range(n))


def test_quality_rules_equal_brute_force(docs):
    got = quality.judge(docs.select("doc_id", "lang", "text", F.lit(1).alias("kept"))).collect()
    assert "q_kept" in got[0].asDict()
    texts = {i: t or "" for i, t, _ in rows_of(docs)}
    for r in got:
        t = texts[r["doc_id"]]
        w = WORD.findall(t)
        seen = collections.Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
        cover = {i + k for i in range(len(w) - 7) if seen[tuple(w[i : i + 8])] > 1 for k in range(8)}
        assert (r["n_words"], r["word_chars"], r["n_repeat_words"]) == (len(w), sum(map(len, w)), len(cover))
        lines = [x for x in t.split("\n") if WORD.search(x)]
        assert (r["n_symbols"], r["n_dup_lines"]) == (sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)))
        assert r["base_failed"] == (len(w) < 20 or 100 * len(cover) > 30 * len(w))
        assert not (r["base_failed"] and r["q_kept"])


def test_clean_minority_is_kept(spark):
    r = np.random.default_rng(8)
    bits = "th er on an re in ti es or ne la le de en st ar".split()
    words = ["".join(r.choice(bits, r.integers(1, 4))) for _ in range(400)]
    other = str.maketrans("abcdefghijklmnopqrstuvwxyz", "qwxzjkvbpygfmucodlhntsriea")
    texts = [" ".join(r.choice(words, 200)) for _ in range(200)]
    texts = [t.translate(other) if i % 20 < 3 else t for i, t in enumerate(texts)]  # 15 percent in other letters
    got = quality.judge(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("lang", F.lit("en"))).collect()
    assert [r["doc_id"] for r in got if not r["kept"]] == []


def _kneser_ney(texts):
    """log10 P(character | three before) by dictionaries; `texts` are (language, text)."""
    fold = lambda t: ["0" if c in "0123456789" else " " if re.fullmatch(r"[\x20\x09-\x0D]", c) else c.translate(LOWER) for c in t]
    levels = {4: collections.Counter()}
    for lang, t in texts:
        s = [" "] * 3 + fold(t)
        levels[4].update((lang, *s[i - 3 : i + 1]) for i in range(3, len(s)))
    for k in (3, 2, 1):
        levels[k] = collections.Counter((g[0], *g[2:]) for g in levels[k + 1])
    cut, total, freed = {}, collections.Counter(), collections.Counter()
    for k, grams in levels.items():
        d = quality._discounts(np.array(list(grams.values())))
        for g, n in grams.items():
            cut[g] = d[min(n, 3) - 1]
            total[k, g[:-1]] += n
            freed[k, g[:-1]] += cut[g]

    def p(g):
        k = len(g) - 1
        if not k:
            return 1 / quality.SYMBOLS
        lower = p((g[0], *g[2:]))
        if (k, g[:-1]) not in total:
            return lower
        return (levels[k].get(g, 0) - cut.get(g, 0)) / total[k, g[:-1]] + freed[k, g[:-1]] / total[k, g[:-1]] * lower

    def logs(lang, t):
        s = [" "] * 3 + fold(t)
        return [math.log10(p((lang, *s[i - 3 : i + 1]))) for i in range(3, len(s))]

    return logs


def test_perplexity_equals_direct_kneser_ney(spark, docs):
    rows = [(i, t, "fr" if i % 3 else "en") for i, t in enumerate(["Été 12, là!\n* x", "", "été là été 7", "日本語 x 日本", "été"] * 3 + [r["text"] for r in docs.where("doc_id < 12").collect()])]
    logs = _kneser_ney([(lang, t) for _, t, lang in rows])
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    for r in quality.judge(df, bits=48).collect():
        words = [w for w in WORD.findall(r["text"]) if re.search(r"[0-9A-Za-z\u0080-\U0010ffff]", w)]
        want = -sum(logs(r["lang"], r["text"])) / len(words) if words else None
        assert r["log10_ppl"] is want or math.isclose(r["log10_ppl"], want, rel_tol=1e-5)
    counts = df.select(F.xxhash64("lang").alias("seed"), "text")
    model = quality.fit(quality.count_codes(counts), 48)
    seed = spark.range(1).select(F.xxhash64(F.lit("fr"))).first()[0]
    (part,) = base.text_parts(pa.array(["été xyz läß Q"]))  # n-grams that the model has not seen
    code, _ = quality.codes_of(part)
    assert np.allclose(quality.logs_of(model, np.full(len(code), seed, np.int64).view(np.uint64), code), logs("fr", "été xyz läß Q"), atol=1e-5)
    assert quality.fit(quality.count_codes(counts), 10).grams[3].cells.size <= 1 << 10  # the bound on what is broadcast


def test_language_model_counts_and_base(docs):
    got = langmodel.language_model(docs.where("doc_id is not null").select("doc_id", "text")).collect()
    assert len(got) == docs.where("doc_id is not null").count()
    texts = [(i, (t or "").encode().lower().split() + [None]) for i, t, _ in rows_of(docs) if i is not None]
    c = collections.Counter(w for i, ws in texts if zlib.crc32(str(i).encode()) % 5 != 1 for w in ws)
    n, v = sum(c.values()), len(c)
    want = {i: (len(ws), sum(c[w] > 0 for w in ws), sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in ws)) for i, ws in texts}
    for r in got:
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (*want[r["doc_id"]][:2], n)
        assert math.isclose(r["base_score"], want[r["doc_id"]][2], rel_tol=1e-9) and r["score"] < 0


def test_language_model_is_a_distribution_and_scores_by_it(spark):
    r = random.Random(9)
    words = [f"w{i}" for i in range(4000)]
    texts = [" ".join(words[min(3999, int(r.expovariate(1 / 700)))] for _ in range(60)) for _ in range(200)] + [" ".join(words)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    learn = df.where("doc_id < 150 or doc_id = 200")
    counts = langmodel.count_tokens(learn.select("text"), "text")
    top = langmodel.frequent(counts)
    model = langmodel.train(learn, "text", top, langmodel.fresh(top))
    n = {x["h"]: x["n"] for x in counts.collect()}
    open_tokens, open_types = top.open_leaves()
    assert open_types.sum() > 1000 and top.tokens == sum(n.values())

    def log(h, first):
        p = langmodel.positions(h, first, top)
        c = np.array([n.get(x, 0) for x in h.view(np.int64).tolist()])
        rest = np.log10((c + 0.5) / (open_tokens + 0.5 * (open_types + 1))[p.member])
        return langmodel.model_logs(p, model) + np.where(p.cls == langmodel.CLASSES - 1, rest, 0.0)

    unseen = (np.arange(64, dtype=np.uint64) << np.uint64(58)) + np.uint64(12345)  # one in each leaf
    every = np.append(np.array(list(n), np.int64).view(np.uint64), unseen)
    for history in (["w1", "w2"], ["w3999", "new"]):
        known = [base.hash_word(x) for x in history]
        h = np.array([[*known, x] for x in every.tolist()], np.uint64).ravel()
        logs = log(h, np.arange(0, len(h) + 1, 3))[2::3]
        assert math.isclose((10**logs).sum(), 1, rel_tol=1e-3)
    got = {x["doc_id"]: x["score"] for x in langmodel.score(df, "doc_id", "text", counts, top, model).collect()}
    for part in base.text_parts(pa.array(texts)):
        h, first = langmodel.tokens_of(part)
        logs = log(h, first)
        assert all(math.isclose(got[i], logs[a:b].sum(), rel_tol=1e-4) for i, (a, b) in enumerate(itertools.pairwise(first)))


PAGE = """<html><head><title>t</title><script>var a="<p>x</p>"</script></head><body><header><h1>Site</h1></header><nav><a href=1>Home</a></nav>
<div class="cookie-notice">We use cookies</div><main><article><h2>Head &amp; more</h2><p>First   line<br>goes on</p><div class="ad">Buy</div><p>Short.</p></article></main>
<aside>Side</aside><section id="comments"><article class="comment"><p>me too</p></article></section><footer>&copy; end</footer></body></html>"""


def test_main_text(spark):
    assert htmltext.main_text(PAGE) == "Head & more\n\nFirst line goes on\n\nShort."
    assert htmltext.main_text(None) == "" and htmltext.main_text("") == "" and htmltext.main_text("<p>Hi</p>") == "Hi"
    assert htmltext.main_text(PAGE[: PAGE.index("Short.") + 3]).endswith("Sho")
    df = spark.createDataFrame([(1, "u", PAGE, 5), (2, None, None, 6)], "page_id long, url string, html string, n_chars long")
    got = {r["page_id"]: r["n_chars"] for r in htmltext.extract(df).collect()}
    assert got == {1: len(htmltext.main_text(PAGE)), 2: 0}


LONG = "Some sentence of the story that goes on for a while, so that its line has a good length. " * 2


def test_windows_find_text_without_marks():
    page = f"<body><div>Top</div><div>x</div><div>y</div><div>z</div><p>{LONG}</p><p>So it was.</p><p>{LONG}</p><p>End.</p><div>a</div><div>b</div><div>c</div><div>d</div><p><a href=1>{LONG}</a></p></body>"
    text = " ".join(LONG.split())
    got = htmltext.main_text(page).split("\n\n")
    assert got[got.index(text) :][:4] == [text, "So it was.", text, "End."]
    assert not {"Top", "x", "c", "d"} & set(got) and got.count(text) == 2  # links weigh nothing
    weights = np.array([3, 3, 3, 100, 3, 3, 3, 3, 3, 50, 40, 3, 3, 3])
    sums = [weights[i : i + htmltext.WINDOW].sum() for i in range(len(weights))]
    want = {j for i, s in enumerate(sums) if s >= htmltext.LEAST for j in range(i, min(len(weights), i + htmltext.WINDOW))}
    assert set(np.flatnonzero(htmltext.between_surges(weights))) == want == {1, 2, 3, 4, 5, 8, 9, 10, 11}


def test_marks_choose_among_surges():
    teaser = "<article><h3>More</h3><p>Short one</p></article>"
    text = " ".join(LONG.split())
    assert htmltext.main_text(f"<p>{LONG}</p>{teaser}<article><h1>T</h1><p>a</p><p>b</p><p>c</p><p>{LONG}</p><p>d</p></article>{teaser}") == "\n\n".join(["T", "a", "b", "c", text, "d"])
    assert htmltext.main_text(f"<main><p>Loading</p></main><p>{LONG}</p>") == text  # the article doesn't surge
    menu = "".join(f"<li><a href={i}>Entry {i}</a></li>" for i in range(4))
    assert htmltext.main_text(f"<article><ul>{menu}</ul><p>{LONG}</p><p><a href=1>One link</a></p></article>") == text + "\n\nOne link"
    assert htmltext.main_text(f"<article><p>Tiny</p></article>{teaser}") == "Tiny\n\nMore\n\nShort one"


def test_decontamination_finds_copies_and_paraphrases(spark, docs):
    items = [(1, "alpha beta gamma delta epsilon zeta eta theta iota kappa. lambda mu nu xi omicron."), (2, None)]
    texts = {r["doc_id"]: r["text"] for r in docs.where("doc_id < 40").collect()}
    rows = [(i, t) for i, t in texts.items()] + [(100, texts[1] + " " + items[0][1] + " " + texts[2]), (101, texts[3] + " alpha beta gamma so delta epsilon theta iota lambda mu nu xi omicron " + texts[4]), (102, None)]
    got = decontaminate.matches(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()
    assert {(r["doc_id"], r["item_id"]) for r in got} == {(100, 1), (101, 1)}
    assert {r["doc_id"]: r["verdict"] for r in got}[100] == "copy"


def test_decontamination_finds_an_item_in_a_third_of_all_rows(spark, docs):
    item = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi."
    texts = [r["text"] for r in docs.where("doc_id < 60").collect()][:60]
    rows = [(i, (" ".join(t.split()[:12]) + " " + item) if i % 3 == 0 else " ".join(t.split()[:28])) for i, t in enumerate(texts)]
    got = decontaminate.matches(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame([(1, item)], "item_id long, text string")).collect()
    assert {(r["doc_id"], r["verdict"]) for r in got} == {(i, "copy") for i in range(0, 60, 3)} and len(got) == 20


@pytest.mark.parametrize("n", [1, 3, 8])
def test_decontamination_on_small_tables(spark, docs, n):
    texts = [r["text"] for r in docs.where("doc_id < 40").orderBy("doc_id").collect()][:n]
    item = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi."
    bench = spark.createDataFrame([(1, item), (2, item), (None, item + " rho")], "item_id long, text string")
    df = spark.createDataFrame([(i, t + " " + item if i == n - 1 else t) for i, t in enumerate(texts)], "doc_id long, text string")
    got = decontaminate.matches(df, bench).collect()
    assert {(r["doc_id"], r["item_id"], r["verdict"]) for r in got} == {(n - 1, i, "copy") for i in (1, 2, None)}


def test_decontamination_equals_the_word_check_on_every_pair(spark, docs):
    r = random.Random(6)
    texts = {x["doc_id"]: x["text"].split() for x in docs.where("doc_id < 60").collect()}
    items = {k: texts[k][5:30] for k in range(0, 40, 4)}
    rows = {k: list(v) for k, v in texts.items()}
    for j, k in enumerate(items):  # some words changed, from none to all
        words = [w if r.random() > j / 9 else "new" + str(r.random()) for w in items[k]]
        rows[100 + k] = texts[k + 1][:20] + words + texts[k + 2][:20]
    df = spark.createDataFrame([(k, " ".join(v)) for k, v in rows.items()], "item_id long, cosine string")
    bench = spark.createDataFrame([(k, " ".join(v)) for k, v in items.items()], "item_id long, text string")
    whole = {k: base.find_words(base.Part(0, np.frombuffer(b := " ".join(v).encode(), np.uint8), np.array([0, len(b)]))).hashes.tolist() for k, v in rows.items()}
    made = [decontaminate.make_item(k, " ".join(v)) for k, v in items.items()]
    want = {(k, m.item_id) for k, h in whole.items() for m in made if decontaminate.verdict(*decontaminate.check(m, h))}
    for block in (500, 3):
        got = decontaminate.matches(df, bench, key="item_id", text="cosine", block=block)
        assert got.columns == ["item_id", "_item_id", "cosine", "overlap", "answer", "verdict"]
        assert {(x["item_id"], x["_item_id"]) for x in got.collect()} == want
    assert len(want) > 12


def test_common_subsequence_equals_table():
    r = np.random.default_rng(5)
    for _ in range(50):
        a, b = r.integers(0, 6, r.integers(1, 20)).tolist(), r.integers(0, 6, r.integers(0, 30)).tolist()
        t = np.zeros((len(a) + 1, len(b) + 1), int)
        for i in range(len(a)):
            for j in range(len(b)):
                t[i + 1, j + 1] = t[i, j] + 1 if a[i] == b[j] else max(t[i, j + 1], t[i + 1, j])
        assert decontaminate.common_subsequence(decontaminate._masks(np.array(a)), len(a), b) == t[-1, -1]


def test_field_on_held_out_examples_and_patterns(spark):
    field = pii.train(pii.labelled_examples())
    held = pii.labelled_examples(150, seed=99)
    found = pii.field_spans(field, [t for t, _ in held])
    right = sum(len(set(g) & set(f)) for (_, g), f in zip(held, found, strict=True))
    assert right >= 0.95 * sum(len(g) for _, g in held) and sum(map(len, found)) <= 1.05 * right
    text = "Éa a.b@c.example.com, 1.2.3.4 and 4111 1111 1111 1111 or +1 (787) 555-1710; 999.1.1.1"
    df = spark.createDataFrame([(1, text), (2, None), (3, "")], "doc_id long, text string")
    got = {r["doc_id"]: r for r in pii.find(df, field=field).collect()}
    spans = pii.joined(pii.pattern_spans(text))
    assert got[1]["base_sha256"] == hashlib.sha256(spans.encode()).hexdigest() and (got[1]["n_email"], got[1]["n_ip"], got[1]["n_card"], got[1]["n_phone"]) == (1, 1, 1, 1)
    assert got[2]["spans"] == got[3]["spans"] == "" and got[2]["base_sha256"] == hashlib.sha256(b"").hexdigest()


def _direct_spans(text):
    out = [(m.start(), m.end(), k) for k in pii.KINDS for m in pii.PATTERNS[k].finditer(text) if pii.valid(k, m.group())]
    return sorted(out, key=lambda s: (s[0], pii.KINDS.index(s[2])))


def test_patterns_equal_the_plain_expressions():
    r = random.Random(2)
    pieces = ["@", "@@", ".", "..", "-", " ", "+", "a", "bc", "é", "1", "22", "255", "256", "4111111111111111", "(", ")", "\n", "+1 ", "a@b.c", "1.2.3.4", "x.y@z-1.co", "%"]
    for _ in range(20_000):
        t = "".join(r.choice(pieces) for _ in range(r.randint(0, 14)))
        assert pii.pattern_spans(t) == _direct_spans(t), t


@pytest.mark.parametrize("unit", ["7", "a", "a1", "1.", "7 ", "@", "a@", "+1(", "1 a. "])
def test_long_texts_take_linear_time_and_bounded_memory(unit):
    field = pii.train(pii.labelled_examples(20), rounds=2)
    size = 1_000_000 if unit in "7a" else 100_000
    text = "x@ " + (unit * size)[:size] + " a@b.co 1.2.3.4"
    tracemalloc.start()
    began = time.perf_counter()
    spans = pii.pattern_spans(text)
    pii.field_spans(field, [text] + ["tel +1 (787) 555-1710"] * 255)
    assert time.perf_counter() - began < 60 and tracemalloc.get_traced_memory()[1] < 300e6
    tracemalloc.stop()
    assert (len(text) - 7, len(text), "ip") in spans


def test_viterbi_equals_enumeration_and_long_decoding():
    field = pii.train(pii.labelled_examples(60), rounds=10)
    texts = [t for t, _ in pii.labelled_examples(40, seed=5)]
    seqs = [pii.tokenise(t) for t in texts]
    short = [pii.features(s)[:4] for s in seqs]
    for ids, got in zip(short, pii.viterbi(field, short), strict=True):
        score = field.weights[ids].sum(axis=1)
        worth = lambda path: field.first[path[0]] + sum(score[k, x] for k, x in enumerate(path)) + sum(field.steps[a, b] for a, b in itertools.pairwise(path))  # noqa: B023, E731
        best = max(worth(p) for p in itertools.product(range(len(pii.LABELS)), repeat=len(ids)))
        assert math.isclose(worth(tuple(got)), best, abs_tol=1e-3)
    for t, s, labels in zip(texts, seqs, pii.viterbi(field, [pii.features(s) for s in seqs]), strict=True):
        starts, ends, again = pii.decode_long(field, t, 0, len(t), most=3)
        assert starts.tolist() == s.starts and again.tolist() == labels.tolist() and (ends - starts).tolist() == list(map(len, s.tokens))


def test_reach_loses_no_span(docs):
    field = pii.train(pii.labelled_examples())
    texts = [t for t, _ in pii.labelled_examples(200, seed=3)] + [r["text"] or "" for r in docs.collect()]
    mixed = [" ".join(texts[i : i + 3]) for i in range(0, 240, 3)]
    if os.path.isdir("/root/testdata/sf0.001"):
        mixed += [t or "" for (t,) in duckdb.sql("select text from '/root/testdata/sf0.001/documents.parquet'").fetchall()]
    found = pii.field_spans(field, mixed)
    assert found == pii.field_spans(field, mixed, reach=None) and sum(map(len, found)) > 200


def test_personal_data_columns_with_taken_names(spark):
    df = spark.createDataFrame([(1, "a@b.co", "old", 3), (None, None, None, None)], "doc_id long, text string, spans string, _k0 int")
    got = pii.find(df, field=pii.train(pii.labelled_examples(20), rounds=2))
    assert got.columns[:3] == ["doc_id", "spans", "_k0"] and "_spans" in got.columns
    assert {(r["doc_id"], r["spans"], r["_k0"], r["_spans"]) for r in got.collect()} == {(1, "old", 3, "email:0:6"), (None, None, None, "")}


def test_licence_places(spark):
    text = "Some words.\nReleased under the MIT License.\nMore words\nLicensed under CC BY-NC 4.0.\nLicensed under CC BY 9.9."
    df = spark.createDataFrame([(1, text), (2, None), (3, "no such line")], "doc_id long, text string")
    got = licenses.scan(df).collect()
    assert [(r["license"], text[r["start"] : r["end"]]) for r in sorted(got, key=lambda r: r["start"])] == [("mit", "Released under the MIT License."), ("cc-by-nc-4.0", "Licensed under CC BY-NC 4.0.")]


def test_compression_decides_between_licences():
    wording = {"short": "it is to be so as we do {license}", "long": "{license} characteristically incomprehensibilities notwithstanding representation"}
    known, plain = licenses.build(wording), licenses.zstandard.ZstdCompressor(level=9)
    long = "characteristically incomprehensibilities notwithstanding representation"
    for text in (f"It is to be so as we do License {long}", f"it is to be so as we do\n# LICENSE {long.upper()}"):  # fewer words, more bytes
        assert [f.license for f in licenses.scan_text(text, known, plain)] == ["long"]
    at = lambda a, b, name, confirmed, spared: licenses.Found(a, b, name, 0.5, 0, 0, confirmed, spared)
    a, shorter, b = at(0, 10, "a", 10, 30), at(0, 8, "a", 8, 24), at(9, 20, "b", 5, 40)
    assert licenses.resolve([a, shorter, b]) == [shorter, b] and licenses.resolve([a, shorter]) == [a]


def test_licences_within_long_lines():
    r = np.random.default_rng(4)
    prose = lambda n: " ".join("".join(r.choice(list("abcdefghilmnorst"), 6)) for _ in range(n))
    known, plain = licenses.build(), licenses.zstandard.ZstdCompressor(level=9)
    for name, wording in licenses.TEMPLATES.items():
        notice = re.sub("[{}]", "", wording)
        text = prose(3000) + " " + notice + " " + prose(2000) + " All rights reserved. " + prose(900) + " " + notice
        got = licenses.scan_text(text, known, plain)
        places = [(i, i + len(notice)) for i in (text.index(notice), text.rindex(notice))]
        assert [(f.start, f.end) for f in got if f.license == name][:: 2 if name == "all-rights-reserved" else 1] == places
        assert [f.license for f in got] == [name, "all-rights-reserved", name]
    near = "This work is licensed under the very GNU General Public License, version 2."
    got = licenses.scan_text(prose(500) + " " + near + " " + near + " " + near.replace("version", "edition"), known, plain)
    assert [(f.license, f.missing, f.extra) for f in got] == [("gpl-2.0", 0, 1)] * 2


@pytest.mark.parametrize("prefix", ["", " * ", "# ", "//", "-- "])
def test_wrapped_licences(spark, prefix):
    known, plain = licenses.build(), licenses.zstandard.ZstdCompressor(level=9)
    for name, wording in licenses.TEMPLATES.items():
        words = re.sub("[{}]", "", wording).split()
        for width in (1, 2, 7, 12):
            lines = [" ".join(words[i : i + width]) for i in range(0, len(words), width)]
            text = "int x;\n" + "".join(f"{prefix}{x}\n" for x in ["Some file", *lines, "and other text"])
            got = licenses.scan_text(text, known, plain)
            assert [(f.license, f.missing, f.extra) for f in got] == [(name, 0, 0)]
            assert text[got[0].start : got[0].end].strip("/").startswith(words[0]) and text[got[0].end :].split()[0].strip("/") in {"and", prefix.strip(), ""}
    df = spark.createDataFrame([(1, f"{prefix}All rights\n{prefix}reserved."), (2, f"{prefix}All rights\n\n{prefix}are")], "doc_id long, text string")
    assert [(r["doc_id"], r["license"]) for r in licenses.scan(df).collect()] == [(1, "all-rights-reserved")]


def test_revisits_outcomes_and_headers(spark):
    rows = [
        ("f1", "http://www.A.org/x/?b=2&a=1#f", 10, "response", '"e1"', None, None, {"etag": '"e1"', "server": "s", "date": "10"}),
        ("f2", "https://a.org/x?a=1&b=2", 20, "response", '"e2"', None, None, {"etag": '"e2"', "server": "s"}),
        ("v0", "a.org/x?a=1&b=2", 5, "revisit", '"e1"', None, None, {}), ("v1", "a.org/x?a=1&b=2", 15, "revisit", 'W/"e1"', None, None, {"date": "15", "server": "no"}),
        ("v2", "a.org/x?a=1&b=2", 250000, "revisit", '"e1"', None, None, None), ("v3", None, 30, "revisit", None, None, None, {}), ("v4", "a.org/x?a=1&b=2", 20, "revisit", None, 3, None, {}),
    ]
    df = spark.createDataFrame(rows, "record_id string, url string, ts long, kind string, etag string, last_modified long, digest string, headers map<string,string>")
    got = {r["record_id"]: r for r in revisits.resolve(df).collect()}
    assert {k: r["outcome"] for k, r in got.items()} == {"v0": "missing", "v1": "resolved", "v2": "changed", "v3": "missing", "v4": "unchecked"}
    assert got["v1"]["merged_headers"] == {"etag": '"e1"', "server": "s", "date": "15"} and got["v2"]["full_id"] == "f2" and got["v4"]["full_id"] == "f1"


def test_revisits_headers_in_any_case_and_ties(spark):
    full = {"Date": "1", "ETAG": '"x"', "Content-Length": "9", "Vary": "a"}
    rows = [("f1", "http://a.org/", 10, "response", '"x"', 5, "d1", full), ("f2", "http://a.org", 10, "response", '"x"', 5, "d2", full | {"server": "s"}),
            ("v1", "https://www.a.org", 11, "revisit", 'W/"x"', None, None, {"dAtE": "2", "Content-length": "0", "VARY": None}),
            ("v2", "a.org", 11, "revisit", None, None, "d2", {"date": "3"}), ("v3", "a.org", 11, "revisit", None, None, "d1", {}), ("v2", "a.org", 11, "revisit", None, None, "d2", {"date": "3"}),
            ("v4", "a.org", None, "revisit", '"x"', None, None, {}), ("v5", "a.org", 12, "revisit", None, 4, "d2", {})]
    df = spark.createDataFrame(rows, "record_id string, url string, ts long, kind string, etag string, last_modified long, digest string, headers map<string,string>").withColumn("_url", F.lit("x"))
    for width in (None, 1, 10**9):
        got = revisits.resolve(df, width).collect()
        assert len(got) == 6 and {r["full_id"] for r in got if r["record_id"] != "v4"} == {"f2"}  # of one time the larger id
        by = {r["record_id"]: r for r in got}
        assert {k: r["outcome"] for k, r in by.items()} == {"v1": "resolved", "v2": "resolved", "v3": "changed", "v4": "missing", "v5": "changed"}
        assert by["v1"]["merged_headers"] == {"dAtE": "2", "ETAG": '"x"', "Content-Length": "9", "Vary": "a", "server": "s"}
        assert by["v2"]["merged_headers"] == {"date": "3", "ETAG": '"x"', "Content-Length": "9", "Vary": "a", "server": "s"}


TAKEN = """size shard slot kept spans start end license saved cid n bits label links group side kind a b v _id _key _k0 _body _bucket _rank _crc _size _shard _slot _from _to _upto _nth _sid _by _seed
_text _row _at _class _order h k n_email n_words score held_out component_id n_shingles n_links copies block taken target source_size cosine overlap verdict i t text_crc32 q1 q2 seed code""".split()


def test_columns_with_clashing_names(spark, docs):
    slim = docs.where("doc_id is not null")
    wide = slim.withColumns({c: F.lit(f"own {c}") for c in TAKEN})
    field = pii.train(pii.labelled_examples(20), rounds=2)
    bench = spark.createDataFrame([(1, " ".join(slim.where("doc_id = 3").first()["text"].split()[:30]))], "item_id long, text string")
    same = lambda df: sorted(map(str, df.collect()))
    for f in (near.near_duplicates, langmodel.language_model, licenses.scan, lambda d: decontaminate.matches(d, bench.withColumns({c: F.lit(1) for c in TAKEN})), lambda d: mixing.mix_sources(d)[0]):
        assert same(f(wide)) == same(f(slim))  # columns that the operator doesn't return
    passing = {"sharding": sharding.shard, "quality": quality.judge, "pii": lambda d: pii.find(d, keep=[c for c in d.columns if c != "text"], field=field)}
    for name, f in passing.items():  # columns that pass through
        plain, got = f(slim), f(wide)
        assert len({c.lower() for c in got.columns}) == len(got.columns), name
        rows = got.collect()
        assert all(r[c] == f"own {c}" for r in rows for c in TAKEN), name
        added = plain.columns[len(slim.columns) - (name == "pii") :]
        prefix = "q_" if name == "quality" else "_"
        names = [base.free(c, [*slim.columns, *TAKEN], prefix) for c in added]
        assert sorted(str([r["doc_id"], *[r[c] for c in names]]) for r in rows) == sorted(str([r["doc_id"], *[r[c] for c in added]]) for r in plain.collect()), name
    for key in ("start", "size"):  # a key of the same name
        named = slim.select(F.col("doc_id").alias(key), "text", "source")
        for f in (near.near_duplicates, langmodel.language_model, licenses.scan, lambda d, key: decontaminate.matches(d, bench, key=key), lambda d, key: mixing.mix_sources(d, key=key)[0]):
            got = f(named, key=key)
            assert got.columns[0] == key and len(set(got.columns)) == len(got.columns)


def test_empty_tables(spark, empty):
    slim = empty.select("doc_id", "text")
    pages = spark.createDataFrame([], "page_id long, url string, html string")
    bench = spark.createDataFrame([(1, "a b c d e")], "item_id long, text string")
    for df in (
        sharding.shard(empty), near.near_duplicates(slim), mixing.mix_sources(empty.select("doc_id", "source", "text"))[0], quality.judge(empty), pii.find(slim, field=pii.train(pii.labelled_examples(20), rounds=2)),
        langmodel.language_model(slim), licenses.scan(slim), htmltext.extract(pages), decontaminate.matches(slim, bench), decontaminate.matches(slim, bench.where("false")), revisits.resolve(revisits.capture_records(pages)),
    ):
        assert df.count() == 0


def test_decontamination_is_fitted_on_every_passage(spark):
    r = random.Random(3)
    texts = [" ".join(f"w{int(r.paretovariate(0.7)) % 4000}" for _ in range(r.choice((0, 1, 31, 33, 64, 65, 200)))) for _ in range(300)]
    parts = list(base.text_parts(pa.array(texts)))
    idf = decontaminate.inverse_frequencies(np.arange(decontaminate.TERMS) % 50, 1000)
    c, _, _ = decontaminate.chunks_of(parts[0])
    dense = np.zeros((int(c.of_row[-1]), decontaminate.TERMS))
    np.add.at(dense, (c.of_word, c.terms), idf[c.terms])
    rows = np.array([dense[a:b].sum(axis=0) for a, b in decontaminate.passages_of(c.of_row)])
    rows /= np.linalg.norm(rows, axis=1, keepdims=True)
    got, n = decontaminate.sketch(spark.createDataFrame([(t,) for t in texts], "t string").repartition(7), "t", idf)
    want = rows.T @ (rows @ decontaminate.test_matrix())
    assert len(parts) == 1 and n == len(rows) and np.abs(got - want).max() < 1e-4 * np.abs(want).max()
    item = decontaminate.unit_rows(np.zeros(20, np.int64), np.arange(20), idf, 1)
    latent = decontaminate.fit(got, n, item)
    assert np.abs(latent.T @ latent - np.eye(latent.shape[1])).max() < 1e-3
    kept, best = np.linalg.norm(rows @ latent) ** 2, (np.linalg.svd(rows, compute_uv=False)[: decontaminate.RANK] ** 2).sum()
    assert latent.shape[1] == decontaminate.RANK and kept > 0.85 * best and np.linalg.norm(decontaminate.times(item, latent)) > 0.99


def test_passages_without_enough_of_an_items_words_are_not_projected(monkeypatch):
    words = [f"w{i}" for i in range(40)]
    item = decontaminate.make_item(1, " ".join(words))
    idf = decontaminate.inverse_frequencies(np.ones(decontaminate.TERMS), 10)
    telling = decontaminate.telling_words([item], idf)
    matrix, seen, real = np.ones((decontaminate.TERMS, 2), np.float32), [], decontaminate.latent_of
    monkeypatch.setattr(decontaminate, "latent_of", lambda *a: seen.append(len(a[0])) or real(*a))

    def found(text):
        raw = np.frombuffer(text.encode(), np.uint8)
        return list(decontaminate.candidates(decontaminate.Part(0, raw, np.array([0, len(raw)])), [item], matrix[:1], matrix, -1.0, telling))

    other = [f"x{i}" for i in range(50)]
    assert not found(" ".join(words[:6] + other)) and not seen  # as many rare words as are asked for, too few in all
    assert [x[5] for x in found(" ".join(other + words))] == ["copy"] and seen
