"""Operators on skewed, clustered, periodic, templated and odd input, against brute force."""

from __future__ import annotations

import math
import random
import re
import time
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from chunkspark.llm import decontaminate, fingerprint, html_text, lang_id, mixing, near_dup, quality, queries, token_count, token_files
from tests.llm.test_operators import DOCS, ODD, brute_components, brute_hits, docs_of, sets_of

# -- 1 -------------------------------------------------------------------------------------------------------


def walked(trees, row, at):
    if trees.left[at] == at:
        return trees.value[at]
    return walked(trees, row, trees.left[at] if row[trees.feature[at]] <= trees.limit[at] else trees.right[at])


def test_flattened_trees_equal_a_walk_node_by_node():
    rng = np.random.default_rng(5)
    x = rng.random((900, 6)).astype(np.float32)
    y = ((x[:, 0] + x[:, 4] * x[:, 2] > 0.8) ^ (rng.random(900) < 0.1)).astype(float)
    trees = quality.fit(x, y, trees=12, depth=3)
    want = [1 / (1 + math.exp(-(trees.base + sum(walked(trees, row, r) for r in trees.roots)))) for row in x[:200]]
    assert np.allclose(trees.score(x[:200]), want)


def test_a_stump_is_the_best_split():
    rng = np.random.default_rng(6)
    x = rng.integers(0, 9, (300, 3)).astype(np.float32)
    y = (x[:, 1] > 5).astype(float) * (rng.random(300) < 0.9)
    stump = quality.fit(x, y, trees=1, depth=1, rate=1.0, least=5)
    p = y.mean()
    best = None
    for f in range(3):
        for limit in np.unique(x[:, f])[:-1]:
            sides = [x[:, f] <= limit, x[:, f] > limit]
            if min(s.sum() for s in sides) >= 5:
                gain = sum((s.sum() * p - y[s].sum()) ** 2 / (s.sum() * p * (1 - p) + 1) for s in sides)
                best = max(best or (0,), (round(gain, 9), -f, -float(limit)))
    root = stump.roots[0]
    assert (stump.feature[root], float(stump.limit[root])) == (-best[1], -best[2])


# -- 3 -------------------------------------------------------------------------------------------------------


def test_a_mixture_keeps_columns_of_any_name(spark):
    rng = random.Random(1)
    names = ("key", "size", "target", "taken", "copy", "short", "row", "epochs", "a b")
    rows = [(i, " ".join(["w"] * rng.randrange(0, 9)), rng.choice("xyz"), *(f"{n}{i}" for n in names)) for i in range(200)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, " + ", ".join(f"`{n}` string" for n in names))
    out = mixing.mixed(df)
    assert out.columns == df.columns
    got = out.collect()
    assert got and all(r[n] == f"{n}{r['doc_id']}" for r in got for n in names)
    assert sum(len(r["text"].split()) for r in got) == mixing.shares(df).agg(F.sum("taken")).first()[0]


# -- 4 -------------------------------------------------------------------------------------------------------


def test_articles_keep_what_only_looks_like_boilerplate():
    show = lambda x: html_text.text_of(html_text.parse(x))
    for kept in ('<h2 id="navigation">K</h2>', '<section id="related-work">K</section>', '<p class="text social-science">K</p>', '<p class="ad-hoc">K</p>', '<p id="reply">K</p>', '<p title="a hidden gem">K</p>', "<p data-x='hidden'>K</p>"):
        assert show(f"<article>{kept}<p>x</p></article>") == "K\nx", kept
    for gone in ('<div class="siteFooter">G</div>', '<div class="share-buttons">G</div>', '<section class="comments">G</section>', '<p class="ad">G</p>', "<p hidden>G</p>", '<p class="a" hidden="">G</p>', '<div class="x cookie-notice">G</div>'):
        assert show(f"<article>{gone}<p>x</p></article>") == "x", gone
    assert show("<body><form action='/'><nav>n</nav><h1>T</h1><p>all of the page</p><input value=v><button>go</button></form></body>") == "T\nall of the page"
    assert show("<form><article><p>in it</p><select><option>o</select></article></form>") == "in it"
    assert show("<p>The text of a page</p><form><p>Your comment</p></form>") == "The text of a page"


def canonical(node):
    inner = [canonical(x) if isinstance(x, html_text.Node) else " ".join(x.split()) for x in node.items]
    return (node.tag, node.attrs, tuple(inner))


def below(node):
    yield node
    for x in node.items:
        if isinstance(x, html_text.Node):
            yield from below(x)


def brute_templates(pages, least):
    """host -> canonical subtrees that recur, by counting sets of pages. least: (pages of the host, inside the article) -> pages."""
    on, hosts, inner = defaultdict(set), defaultdict(set), set()
    for url, page in pages:
        root = html_text.parse(page)
        host, whole = url.split("/")[2], canonical(root)
        hosts[host].add(whole)
        inside = {id(n) for top in below(root) if top.tag in ("article", "main") for n in below(top) if n is not top}
        for n in below(root):
            if n.tag not in ("#root", "html", "head", "body"):
                on[host, canonical(n)].add(whole)
                if id(n) in inside:
                    inner.add((host, canonical(n)))
    return {(h, c) for (h, c), seen in on.items() if len(seen) >= least(len(hosts[h]), (h, c) in inner)}


def test_templates_equal_brute_force(spark):
    rng = random.Random(9)
    pages = []
    for i in range(260):
        host = rng.choice(["big.example"] * 8 + ["mid.example", "small.example"])
        section = rng.randrange(3)  # none is on half of a large host's pages
        parts = [f"<div><b>Section {section}</b><span>menu</span></div>", f"<p>{rng.choice(['quoted', 'own ' + str(i)])}</p>"]
        rng.shuffle(parts)
        pages.append((f"https://{host}/{i}", f"<body>{''.join(parts)}<article><p>Story {i}</p><p>{rng.choice(['Both', 'Both', 'Odd ' + str(i)])}</p><i>Sign</i></article></body>"))
    pages += pages[:20]
    least = lambda n, inside: max(20, math.ceil(n * 0.9)) if inside else max(5, math.ceil(min(n / 2, 4 * math.sqrt(n))))
    want = brute_templates(pages, least)
    df = spark.createDataFrame([(i, u, h) for i, (u, h) in enumerate(pages)], "page_id long, url string, html string")
    found = {r["host"]: set(r["hashes"]) for r in html_text.templates(df).collect()}
    got = set()
    for url, page in pages:
        root = html_text.parse(page)
        html_text.hash_subtrees(root)
        got |= {(url.split("/")[2], canonical(n)) for n in below(root) if n.hash in found.get(url.split("/")[2], ())}
    assert got == want and any(c[0] == "div" for h, c in want if h == "big.example")
    plain = html_text.extract(df).collect()
    old = html_text.BROADCAST_HASHES
    html_text.BROADCAST_HASHES = 0
    try:
        assert sorted(html_text.extract(df).collect()) == sorted(plain)
    finally:
        html_text.BROADCAST_HASHES = old


# -- 5 -------------------------------------------------------------------------------------------------------


def test_pages_of_one_template_are_no_copies_and_hide_none(spark):
    rng = random.Random(12)
    vocabulary = [f"w{i}" for i in range(20_000)]
    some = lambda n: [rng.choice(vocabulary) for _ in range(n)]
    template = some(140)
    texts = [template + some(60) for _ in range(400)]
    for k in range(150):  # chains of copies among them, with one word changed at a time
        own = list(texts[k % 30])
        own[rng.randrange(140, 200)] = rng.choice(vocabulary)
        texts.append(own)
    texts = [" ".join(t) for t in texts]
    rng.shuffle(texts)
    got = {r["doc_id"]: r["component_id"] for r in near_dup.near_duplicates(docs_of(spark, texts), 5, 80, 100).collect()}
    assert got == brute_components(list(range(len(texts))), sets_of(texts, 5), 80, 100)


def test_regrouping_keeps_partners_together(spark):
    rng = random.Random(13)
    base = [f"b{i}" for i in range(60)]
    texts = []
    for _ in range(60):
        own = list(base)
        for _ in range(rng.randrange(4)):
            own[rng.randrange(60)] = f"x{rng.randrange(1000)}"
        texts.append(" ".join(own))
    df = docs_of(spark, texts)
    left = df.select(F.lit(0).cast("long").alias("group"), F.col("doc_id").alias("rep"), F.lit(1).cast("long").alias("n_shingles"), F.col("doc_id").alias("comp"))
    got = {r["rep"]: r["group"] for r in near_dup.regrouped(left, df.select(F.col("doc_id").alias("rep"), "text"), 3, 80, 100).collect()}
    linked = brute_components(list(range(60)), sets_of(texts, 3), 80, 100)
    for a in range(60):
        for b in range(a):
            if linked[a] == linked[b]:
                assert got[a] == got[b]


# -- 6 -------------------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def coder():
    from chunkspark import _tokenizer_assets

    return queries.tokenizer_file("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


def test_counts_of_odd_texts_and_of_nothing(spark, coder):
    odd = docs_of(spark, ODD).unionByName(spark.createDataFrame([(None, "no id", None, None, None, None)], DOCS))
    count = token_count.encoder(*coder)
    rows = token_count.recounted(odd, *coder, queries.op6_edits()).collect()
    assert len(rows) == len(ODD) + 1
    for r in rows:
        if r["doc_id"] is not None:
            text = ODD[r["doc_id"]] or ""
            assert (r["n_chars"], r["n_tokens"]) == (len(text), count(text))
    assert token_count.recounted(odd.limit(0), *coder, queries.op6_edits()).count() == 0


def test_kept_trees_take_edits_from_a_table(spark, coder):
    rng = random.Random(3)
    count = token_count.encoder(*coder)
    texts = [" ".join(rng.choice(["alpha", "beta", "it's", "12", "é"]) for _ in range(n)) for n in (0, 3, 2000, 20_000)] + [None]
    trees = token_count.grown(docs_of(spark, texts), *coder)
    now = {i: t or "" for i, t in enumerate(texts)}
    for _ in range(2):
        edits = []
        for i in (0, 2, 3, 4, 77, None):
            size = len(now.get(i, ""))
            edits += [(i, k, rng.randrange(size + 1), rng.choice([0, 3, 700, None]), rng.choice(["", " new words", "x" * 900, None])) for k in range(3)]
        for i, _, at, drop, put in edits:
            if i in now:
                now[i] = now[i][:at] + (put or "") + now[i][min(len(now[i]), at + (drop or 0)) :] if at <= len(now[i]) else now[i] + (put or "")
        table = spark.createDataFrame(edits, "doc_id long, edit_no int, at long, drop long, put string")
        trees = token_count.edited(trees, table, *coder)
        got = {r["doc_id"]: r for r in trees.collect()}
        assert {i: r["text"] for i, r in got.items()} == now
        for i, r in got.items():
            assert r["n_tokens"] == count(now[i]) == sum(n["tokens"] for n in r["leaves"])
        assert got[1]["recoded_chars"] == 0 and got[3]["recoded_chars"] < len(now[3]) / 4
        trees = trees.drop("recoded_chars")
    assert token_count.edited(trees.limit(0), table, *coder).count() == 0
    assert token_count.edited(trees, table.limit(0), *coder).agg(F.sum("recoded_chars")).first()[0] == 0


# -- 7 -------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("limit", [1 << 20, -1])
def test_periodic_texts(spark, limit):
    items = [(1, "a " * 300), (2, "a b " * 40), (3, "a b c " * 9), (4, "a"), (5, "b b"), (6, "c " * 10)]
    texts = ["a " * 500, "a b " * 60 + "x " + "a " * 12, "b a " * 7, "c b a " * 30, "c " * 11, "x y", None]
    df = docs_of(spark, texts)
    got = decontaminate.contamination(df, spark.createDataFrame(items, "item_id long, text string"), limit).collect()
    want = brute_hits(texts, items)
    for r in got:
        assert (r["n_words"], sum(s["end"] - s["begin"] for s in r["spans"]), r["items"]) == want[r["doc_id"]]
    assert len(got) == len(texts)


def test_a_word_repeated_without_end_takes_seconds():
    from chunkspark.llm.words import ALNUM, pieces, word_hashes
    import pyarrow as pa

    began = time.perf_counter()
    text = "a " * 200_000
    ix = decontaminate.index([("1", text)])
    for _, data, offsets in pieces(pa.array([text])):
        hashes, _, _, first = word_hashes(data, offsets, ALNUM)
        hit, found = decontaminate.hits(ix, hashes, first)
        assert hit.all() and found == {0: {0}}
    assert time.perf_counter() - began < 20


# -- 8 -------------------------------------------------------------------------------------------------------


def test_another_tokenizer_gives_its_own_ids():
    from tokenizers import Tokenizer

    path = queries.tokenizer_file("byte_bpe_50k.json")
    encode, own = token_files.Encoder(path), Tokenizer.from_file(path)
    texts = ["Some Text, with CAPS  and\n\nlines. ", "", "été 你好!!"]
    raw = [t.encode() for t in texts]
    ids, first = encode(np.frombuffer(b"".join(raw), np.uint8), np.cumsum([0, *map(len, raw)]))
    assert not encode.pieced and token_files.Encoder(queries.tokenizer_file("word_bpe_49k.json")).pieced
    for k, t in enumerate(texts):
        assert ids[first[k] : first[k + 1]].tolist() == own.encode(t, add_special_tokens=False).ids


# -- 9 -------------------------------------------------------------------------------------------------------


def brute_language(rows, text):
    """Language and score by the rule, counted in plain dictionaries."""
    langs = sorted({lang for lang, _ in rows})
    word = lambda t: re.findall(r"[^\W\d_]+", t.lower())
    cut = lambda w, n: [p[i : i + n] for p in [f"_{w}_" if n > 1 else w] for i in range(len(p) - n + 1)]
    tables = [defaultdict(Counter) for _ in range(5)]
    for lang, t in rows:
        for w in word(t):
            tables[0][w][lang] += 1
            for n in range(1, 5):
                for g in cut(w, n):
                    tables[n][g][lang] += 1
    totals = [{x: sum(c[x] for c in t.values()) + 0.5 * len(t) for x in langs} for t in tables]
    sums = dict.fromkeys(langs, 0.0)
    for w in word(text):
        keys = (0, [w]) if w in tables[0] else next(((n, k) for n in (4, 3, 2, 1) if (k := [g for g in cut(w, n) if g in tables[n]])), None)
        if keys:
            for x in langs:
                sums[x] += sum(math.log((tables[keys[0]][g][x] + 0.5) / totals[keys[0]][x]) for g in keys[1]) / len(keys[1])
    best = max(langs, key=lambda x: (sums[x], [-ord(c) for c in x]))
    return best, 1 / sum(math.exp(min(700, sums[x] - sums[best])) for x in langs)


def test_scores_equal_brute_force(spark, sf):
    rows = [(r["lang"], r["text"][:300]) for r in spark.read.parquet(f"{sf}/documents.parquet").filter("lang is not null and text is not null").orderBy("doc_id").limit(80).collect()]
    df = spark.createDataFrame([(None, t, x) for x, t in rows], "doc_id long, text string, lang string")
    model = lang_id.train(df)
    asked = [" ".join(t.split()[:5]) for _, t in rows[:25]] + ["zzqxv", "the", "Ünknöwn wörds"]
    got = lang_id.predict(spark.createDataFrame(list(enumerate(asked)), "doc_id long, text string"), model).collect()
    for r in got:
        lang, score = brute_language(sorted(set(rows)), asked[r["doc_id"]])
        assert abs(r["score"] - score) < 1e-3 and (r["lang_pred"] == lang or score < 0.51)


def test_texts_without_letters_and_samples_of_odd_tables(spark):
    docs = spark.createDataFrame([(None, f"the word {i}", "en") for i in range(40)] + [(None, f"das Wort {i}", "de") for i in range(3)] + [(1, "le mot", "fr")] * 50, "doc_id long, text string, lang string")
    model = lang_id.train(docs)
    assert model.langs == ("de", "en", "fr")
    assert sorted(map(tuple, lang_id.sample(docs).groupBy("lang").count().collect())) == [("de", 3), ("en", 40), ("fr", 1)]
    few = {r["lang"]: r["count"] for r in lang_id.sample(docs, 30).groupBy("lang").count().collect()}
    assert few["de"] == 3 and few["fr"] == 1 and few["en"] < 30
    asked = spark.createDataFrame([(0, "½ ²"), (1, "12 _ ٣"), (2, "Ⅷ x²y the"), (3, None)], "doc_id long, text string")
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in lang_id.predict(asked, model).collect()}
    assert got[0] == got[1] == got[3] == ("und", 0.0) and got[2][0] == "en"
    assert lang_id.predict(asked.limit(0), model).count() == 0


# -- 10 ------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize(("rows", "how", "most"), [
    ([(i, f"t{i}") for i in range(20_000)] + [(1 << 60, "far")], {}, 600),
    ([(i, f"t{i}") for i in range(3000)] + [(-(1 << 62), "far")], {"bucket_rows": 5, "most_parts": 8}, 25),
    ([(None, f"n{i}") for i in range(2000)] + [(i % 7, f"x{i}") for i in range(2000)] + [((1 << 62) + i, f"y{i}") for i in range(2000)], {"bucket_rows": 20, "most_parts": 16}, 400),
    ([(1, "a"), (1, "a"), (2, "b")], {}, 3),
    ([(7, "one")], {}, 1),
])
def test_neighbours_in_even_ranges(spark, rows, how, most):
    near = fingerprint.with_next(spark.createDataFrame(rows, "doc_id long, text string"), **how)
    got = near.withColumn("next_text", F.lead("text").over(fingerprint.order())).filter("copy = 0").collect()
    got.sort(key=lambda r: (-(1 << 64) if r["doc_id"] is None else r["doc_id"], r["tie"]), reverse=True)
    assert [r["text"] for r in got[1:]] + [got[0]["text"]] == [r["next_text"] for r in got] and len(got) == len(rows)
    assert max(Counter(r["bucket"] for r in got).values()) <= most


# -- pipeline ------------------------------------------------------------------------------------------------


def test_every_stage_takes_odd_empty_and_clashing_tables(spark, tmp_path):
    import corpus_pipeline as cp

    kind = DOCS + ", `key` string, size long, `group` string, rep string, component_id string, row string"
    rows = [(i, t, "en", None if i % 3 else "s", len(t or ""), "k", f"key{i}", -i, "g", "r", "c", "row") for i, t in enumerate(ODD)]
    rows += [(None, "no id here at all", *[None] * 10), (None, None, *[None] * 10), rows[4], rows[4]]
    docs = spark.createDataFrame(rows, kind)
    spark.createDataFrame([(1, "word " * 12), (None, "no id here at all")], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    spark.createDataFrame([(4, 1, 0), (5, 0, 0), (None, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    known = {tuple(r) for r in docs.collect()}
    for name, stage in cp.STAGES[:-1]:
        out = stage(spark, docs, str(tmp_path))
        assert out.columns == docs.columns, name
        got = out.collect()
        if name.startswith("mixing"):
            assert {(r["doc_id"], r["key"], r["size"]) for r in got} <= {(r[0], r[6], r[7]) for r in rows}
        else:
            assert {tuple(r) for r in got} <= known, name
        assert stage(spark, docs.limit(0), str(tmp_path)).count() == 0, name
    once = cp.distinct(spark, docs, str(tmp_path)).collect()
    assert sorted(r["doc_id"] for r in once if r["doc_id"] is not None) == [0, 1, 2, 3, 4, 5, 7, 8] and sum(r["doc_id"] is None for r in once) == 2
    clean = cp.unseen(spark, docs, str(tmp_path)).collect()
    assert {r["doc_id"] for r in clean} == {0, 1, 2, 3, 4, 5, 7, 8, 9, None}
    assert cp.tokens(spark, docs, str(tmp_path)).count() == len(rows) and cp.tokens(spark, docs.limit(0), str(tmp_path)).count() == 0


def test_groups_beyond_the_paired_blocks(spark, monkeypatch):
    """The same corpus with every unsettled group of several blocks grouped anew."""
    monkeypatch.setattr(near_dup, "PAIRED_BLOCKS", 1)
    test_pages_of_one_template_are_no_copies_and_hide_none(spark)


def test_components_take_one_job_a_round_and_leave_the_driver_no_shuffles(spark, monkeypatch):
    from chunkspark.llm import components as c
    from chunkspark.session import materialise

    rounds = []
    monkeypatch.setattr(c, "materialise", lambda df, label: rounds.append(label) or materialise(df, label))
    runs = spark._jsparkSession.sharedState().statusStore()
    shuffles = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().mapOutputTracker().shuffleStatuses()
    edges = spark.createDataFrame([(i, i + 1) for i in range(100)] + [(300, 200)], "u long, v long")
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    ran, held = runs.executionsCount(), shuffles.size()
    found = c.components(edges)
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    assert runs.executionsCount() - ran == len(rounds) > 4  # the first table is a job too
    for _ in range(40):  # Spark's cleaner has a thread of its own
        if shuffles.size() - held < 10:
            break
        time.sleep(0.5)
    assert shuffles.size() - held < 10  # of two rounds at most
    assert {r["node"]: r["root"] for r in found.collect()} == {i: 0 for i in range(101)} | {200: 200, 300: 200}
    assert c.components(edges.limit(0)).collect() == []
