"""Operators of the training-data pipeline against brute force, round trips and held-out accuracy."""

from __future__ import annotations

import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from hypothesis import given, settings, strategies as st
from pyspark.sql import functions as F

from chunkspark.llm import chat, components, decontaminate, fingerprint, html_text, lang_id, mixing, near_dup, quality, queries, token_count, token_files, words

DOCS = "doc_id long, text string, lang string, source string, n_chars long, kept string"


def docs_of(spark, texts, first=0):
    """Documents with an extra column whose name clashes with an operator's own."""
    rows = [(first + i, t, "en", "s", len(t or ""), "clash") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


ODD = [None, "", " ", "a", "word " * 5, "x" * 300_000, "word " * 60_000, "Tür — ça 你好 😀 " * 40, "\n\t\r", "word " * 5]


@pytest.fixture(scope="module")
def odd(spark):
    df = docs_of(spark, ODD)
    return df.unionByName(spark.createDataFrame([(None, "no id here at all", None, None, None, None)], DOCS))


def fold(text):
    return re.sub("[A-Z]", lambda m: m[0].lower(), text or "")


# -- words ---------------------------------------------------------------------------------------------------


@settings(max_examples=60, deadline=None)
@given(st.lists(st.one_of(st.none(), st.text(alphabet="aAbZ 09,\n\té你\x0b\x1c\x85", max_size=40)), max_size=8))
def test_words_are_those_of_the_pattern(texts):
    for table, pattern in ((words.NOT_SPACE, r"[^\x20\x09-\x0D]+"), (words.ALNUM, r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")):
        seen = {}
        for row, data, offsets in words.pieces(pa.array(texts, pa.string()), 16):
            hashes, _, _, first = words.word_hashes(data, offsets, table)
            for k in range(len(offsets) - 1):
                want = re.findall(pattern, fold(texts[row + k]))
                own = hashes[first[k] : first[k + 1]].tolist()
                assert len(own) == len(want)
                for w, h in zip(want, own, strict=True):
                    assert seen.setdefault(w, h) == h
        assert len(set(seen.values())) == len(seen)


# -- 1 -------------------------------------------------------------------------------------------------------


def test_quality_on_held_out_labels(spark, sf):
    d = sf.replace("0.001", "0.01")
    got = queries.op1_quality(spark, d).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").filter("held_out").toPandas()
    rank, good = got.score.rank(), got.quality == 1
    auc = (rank[good].sum() - good.sum() * (good.sum() + 1) / 2) / (good.sum() * (~good).sum())
    assert auc > 0.95 and (got.predicted == got.quality).mean() > 0.95


def test_trees_fit_a_rule_and_flatten():
    x = np.random.default_rng(2).random((2000, 5)).astype(np.float32)
    y = ((x[:, 1] > 0.5) ^ (x[:, 3] > 0.3)).astype(float)
    trees = quality.fit(x, y)
    assert ((trees.score(x) >= 0.5) == (y == 1)).mean() > 0.98
    assert (trees.left < len(trees.left)).all() and len(trees.score(x[:0])) == 0
    for one in (quality.fit(x, np.ones(2000)), quality.fit(x[:3], y[:3])):
        assert np.isfinite(one.score(x)).all()


def test_quality_of_odd_texts(spark, odd):
    labels = spark.createDataFrame([(3, 1), (3, 0), (4, None), (99, 1), (None, 1)], "doc_id long, quality int")
    trees = quality.train(odd, labels)
    rows = quality.score(odd, trees).collect()
    assert len(rows) == len(ODD) + 1 and all(0 <= r["score"] <= 1 for r in rows)
    assert quality.passing(odd, trees, 0.0).count() == len(ODD) + 1
    assert quality.passing(odd, trees).schema == odd.schema
    assert quality.score(odd.limit(0), trees).count() == 0


# -- 2 -------------------------------------------------------------------------------------------------------

TURNS = "conv_id long, turn long, role string, text string, target string"


@settings(max_examples=12, deadline=None)
@given(turns=st.lists(st.tuples(st.sampled_from(["user", "assistant", "a\nb\\", None]), st.one_of(st.none(), st.text(alphabet="<>/s\\[]INST \nSYé", max_size=30))), min_size=1, max_size=6))
def test_chat_round_trip(spark, turns):
    df = spark.createDataFrame([(1, i, r, t, "clash") for i, (r, t) in enumerate(turns)], TURNS)
    got = chat.digest(chat.expand(df)).first()
    said = [t or "" for r, t in turns if r == "assistant"]
    assert got["n_turns"] == len(turns)
    assert got["turns_sha256"] == hashlib.sha256("".join(f"{r or ''}\n{t or ''}\n" for r, t in turns).encode()).hexdigest()
    assert (got["loss_chars"], got["loss_sha256"]) == (len("".join(said)), hashlib.sha256("".join(said).encode()).hexdigest())


def test_chat_examples(spark):
    df = spark.createDataFrame([(1, 0, "user", "hi", ""), (1, 1, "assistant", "yo </s>", ""), (1, 2, "user", "so", ""), (1, 3, "assistant", "ok", ""), (1, 4, "user", "bye", ""), (None, 0, None, None, "")], TURNS)
    rows = {(r["conv_id"], r["target"]): r for r in chat.expand(df).collect()}
    one = rows[1, 1]
    assert one["text"] == "<s>user\nhi</s><s>assistant\nyo <\\/s></s>"
    assert one["text"][one["loss_start"] : one["loss_start"] + one["loss_chars"]] == "yo <\\/s>"
    assert rows[1, 3]["text"].startswith(one["text"]) and rows[1, None]["whole"] and not rows[1, 3]["whole"]
    assert rows[None, None]["text"] == "<s>\n</s>"
    assert chat.digest(chat.expand(df.limit(0))).count() == 0


# -- 3 -------------------------------------------------------------------------------------------------------


def goal_of(sizes):
    """Targets by resharing until none is above its limit."""
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    out, free, left = {}, set(names), float(sum(sizes.values()))
    while free:
        total = sum(weight[s] for s in free)
        over = [s for s in free if left * weight[s] / total >= 3 * sizes[s]]
        if not over:
            return out | {s: left * weight[s] / total for s in free}
        for s in over:
            out[s] = 3.0 * sizes[s]
        left -= sum(out[s] for s in over)
        free -= set(over)
    return out


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_mixing_targets_and_cuts(spark, seed):
    rng = random.Random(seed)
    names = [None, "a", "b", "B", "é", "zz", "hot"]
    rows = [(i, " ".join(["w"] * rng.randrange(0, 30)), "en", rng.choice(names + ["hot"] * 5), 0, "") for i in range(400)]
    rows += [rows[5]] * 3 + [(1000, None, "en", "none", 0, "")]
    df = spark.createDataFrame(rows, DOCS)
    got = mixing.shares(df).collect()
    sizes = {}
    for r in rows:
        sizes[r[3]] = sizes.get(r[3], 0) + len((r[1] or "").split())
    want, taken = goal_of(sizes), {}
    for r in got:
        assert r["source_size"] == sizes[r["source"]] and abs(r["target"] - want[r["source"]]) < 1e-6 * (1 + want[r["source"]])
        assert 0 <= r["taken"] <= 3 * r["size"]
        taken[r["source"]] = taken.get(r["source"], 0) + r["taken"]
    for s in sizes:
        assert abs(taken[s] - want[s]) <= 4
    again = mixing.shares(df.repartition(7)).select("doc_id", "size", "taken")
    assert sorted(map(tuple, again.collect()), key=str) == sorted(((r["doc_id"], r["size"], r["taken"]) for r in got), key=str)
    words_out = mixing.mixed(df).select(mixing.n_words(F.col("text")).alias("n"), "*").collect()
    assert sum(r["n"] for r in words_out) == sum(taken.values())
    assert mixing.mixed(df).columns == df.columns


def test_mixing_of_odd_texts(spark, odd):
    assert mixing.shares(odd).count() == len(ODD) + 1
    assert mixing.shares(odd.limit(0)).count() == 0 and mixing.mixed(odd.limit(0)).count() == 0
    assert mixing.mixed(odd).count() > 0


# -- 4 -------------------------------------------------------------------------------------------------------

PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var a="</p>";</script></head><body>
<header><h1>Site</h1></header><nav><ul><li><a href="/x">x</a></li></ul></nav><!-- <p>no</p> --><div class="ad">Buy</div><div id="cookie-notice">We use</div>
<article><h1>Head &amp; more</h1><p><b>One&nbsp;two<br><p>Three  four
five<div class="share-buttons">Share</div><ul><li>a<li>b</ul><form><input>name</form><section class="comments"><p>Nice!</p></section></article>
<aside>side</aside><div class="promo-box">{}</div><footer>&copy; me</footer></body></html>"""


def test_main_text():
    assert html_text.text_of(html_text.parse(PAGE)) == "Head & more\nOne two\nThree four five\na\nb"
    for bad in ("", "<", "<p", "<p>a", "a</p>", "<b a='>' c=\"d>", "<script>x", "<!--", "&#0;&bogus;&lt", "</", "<a<b>c", "<p " + "x='" * 2000):
        assert isinstance(html_text.text_of(html_text.parse(bad)), str)
    assert html_text.text_of(html_text.parse("<p>a</p>b<div>c</div>")) == "a\nb\nc"
    assert html_text.text_of(html_text.parse("<div>" * 50_000 + "deep")) == "deep"


def test_templates_are_counted_per_host(spark):
    def page(host, i):
        banner = "<div>Free shipping today</div>" if host == "shop.example" else "<div>Only here %d</div>" % i
        return (i, f"https://{host}/p/{i}", f"<body>{banner}<div><p>Story {host} number {i}</p></div></body>", "clash")

    rows = [page("shop.example", i) for i in range(12)] + [page("other.example", 100 + i) for i in range(12)]
    rows += [(200, "https://copy.example/a", "<body><p>Same page</p></body>", "")] * 9 + [(300, None, None, ""), (301, "https://shop.example/x", "", "")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string, text string")
    got = html_text.extract(df).collect()
    by = {r["page_id"]: r["text"] for r in got}
    assert len(got) == len(rows)
    assert by[3] == "Story shop.example number 3" and by[103] == "Only here 103\nStory other.example number 103"
    assert by[200] == "Same page"  # copies of one page are no template
    assert by[300] == by[301] == ""
    assert html_text.extract(df.limit(0)).count() == 0


def test_pages_of_the_tables(spark, sf):
    import html

    rows = html_text.extract(spark.read.parquet(f"{sf}/pages.parquet")).join(spark.read.parquet(f"{sf}/pages.parquet").select("page_id", "html"), "page_id").collect()
    for r in rows:
        article = re.search("<article>(.*?)</article>", r["html"], re.S)[1]
        blocks = [" ".join(html.unescape(re.sub("<[^>]*>", "", b)).split()) for b in re.split("</?(?:p|h1)>", article)]
        assert r["text"] == "\n".join(b for b in blocks if b)


# -- 5 -------------------------------------------------------------------------------------------------------


def sets_of(texts, n):
    out = []
    for t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", fold(t))
        out.append(frozenset(tuple(w[i : i + n]) for i in range(len(w) - n + 1)) if len(w) >= n else frozenset([tuple(w)] if w else []))
    return out


def brute_components(ids, sets, over, under):
    parent = {i: i for i in ids}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(ids)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and under * both >= over * (len(sets[i]) + len(sets[j]) - both):
                a, b = find(ids[i]), find(ids[j])
                parent[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def test_near_duplicates_equal_brute_force(spark):
    """A family whose copies straddle the threshold, larger than one block, among other documents."""
    rng = random.Random(11)
    vocabulary = [f"w{i}" for i in range(3000)]
    base = [rng.choice(vocabulary) for _ in range(120)]
    texts = []
    for _ in range(300):
        own = list(base)
        for _ in range(rng.randrange(0, 9)):
            own[rng.randrange(len(own))] = rng.choice(vocabulary)
        texts.append(" ".join(own))
    texts += [" ".join(rng.choice(vocabulary) for _ in range(rng.randrange(1, 60))) for _ in range(200)]
    texts += texts[:40] + [t.upper() for t in texts[300:310]]
    rng.shuffle(texts)
    for n, over in ((3, 85), (5, 80)):
        got = {r["doc_id"]: r for r in near_dup.near_duplicates(docs_of(spark, texts), n, over, 100).collect()}
        sets = sets_of(texts, n)
        want = brute_components(list(range(len(texts))), sets, over, 100)
        assert {i: r["component_id"] for i, r in got.items()} == want
        assert all(r["n_shingles"] == len(sets[i]) and r["kept"] == (want[i] == i) for i, r in got.items())


def test_near_duplicates_of_odd_texts(spark, odd):
    got = near_dup.near_duplicates(odd, 3, 85, 100).collect()
    by = {r["doc_id"]: r for r in got}
    assert len(got) == len(ODD) + 1
    assert by[0]["n_shingles"] == 0 and by[0]["kept"] and by[1]["component_id"] == 1
    assert by[4]["component_id"] == by[6]["component_id"] == by[9]["component_id"] == 4 and not by[9]["kept"]
    assert by[None]["component_id"] is None and by[None]["kept"]
    twice = near_dup.near_duplicates(odd.unionByName(odd), 3, 85, 100)
    assert twice.count() == 2 * len(got) and near_dup.near_duplicates(odd.limit(0)).count() == 0


def test_near_duplicates_of_an_id_with_two_texts(spark):
    import corpus_pipeline as cp

    a, b, c, d = (" ".join(f"{k}{i}" for i in range(40)) for k in "abcd")
    rows = [(3, a), (5, a), (5, b), (7, b), (5, ""), (9, c), (8, c), (8, d), (10, d), (2, d + " more"), (11, "alone here"), (12, None), (None, a)]
    df = spark.createDataFrame([(i, t, "en", "s", 0, "clash") for i, t in rows], DOCS)
    got = near_dup.near_duplicates(df, 3, 85, 100).collect()
    assert len(got) == len(rows)
    want = {3: 3, 5: 3, 7: 3, 2: 2, 8: 2, 9: 2, 10: 2, 11: 11, 12: 12, None: None}
    assert all(r["component_id"] == want[r["doc_id"]] for r in got if r["doc_id"] is not None)
    assert all(r["kept"] == (want[r["doc_id"]] == r["doc_id"]) for r in got)
    once = cp.distinct(spark, df, "")
    assert once.schema == df.schema
    kept = {(r["doc_id"], r["text"]) for r in once.collect()}
    assert kept == {(3, a), (5, b), (5, ""), (8, c), (2, d + " more"), (11, "alone here"), (12, None), (None, a)}


@settings(max_examples=8, deadline=None)
@given(pairs=st.lists(st.tuples(st.integers(0, 30), st.integers(0, 30)), min_size=1, max_size=40))
def test_components(spark, pairs):
    got = {r["node"]: r["root"] for r in components.components(spark.createDataFrame(pairs, "u long, v long")).collect()}
    parent = {x: x for p in pairs for x in p}
    for _ in parent:
        for a, b in pairs:
            parent[a] = parent[b] = min(parent[a], parent[b])
    assert got == {x: r for x, r in parent.items() if any(x in p and p[0] != p[1] for p in pairs)}


def test_signature_bound():
    assert near_dup.least_matches(64, 0.85) == 39 and near_dup.least_matches(64, 1.0) == 64


# -- 6 -------------------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def count():
    from chunkspark import _tokenizer_assets

    return token_count.encoder(queries.tokenizer_file("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


@settings(max_examples=60, deadline=None, suppress_health_check=list(__import__("hypothesis").HealthCheck))
@given(st.text(alphabet="ab  \n\té1,.'s", max_size=4000), st.lists(st.tuples(st.integers(0, 4200), st.integers(0, 900), st.text(alphabet="ab \né", max_size=900)), max_size=4))
def test_edits_count_as_whole_texts_do(count, text, edits):
    tree = token_count.SumTree(text, count)
    assert tree.tokens == count(text)
    for at, drop, put in edits:
        at = min(at, len(text))
        text = text[:at] + put + text[at + drop :]
        tree.edit(at, drop, put)
        assert "".join(tree.segments) == text and tree.tokens == count(text)


def test_an_edit_recodes_little(count):
    text = "some words here, " * 5000
    tree = token_count.SumTree(text, count)
    before = tree.encoded
    tree.edit(40_000, 5, "other")
    assert tree.encoded - before < 4 * token_count.SEGMENT and tree.tokens == count(text[:40_000] + "other" + text[40_005:])


def test_token_counts_of_odd_texts(spark, odd):
    from chunkspark import _tokenizer_assets

    rows = token_count.recounted(odd.filter("doc_id <> 5 or doc_id is null"), queries.tokenizer_file("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, queries.op6_edits).collect()
    assert len(rows) == len(ODD) and {r["n_tokens"] for r in rows if r["doc_id"] in (0, 1)} == {0}


# -- 7 -------------------------------------------------------------------------------------------------------


def brute_hits(texts, items):
    pattern = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
    wins = {}
    for item, t in items:
        w = re.findall(pattern, fold(t))
        k = min(10, len(w))
        for i in range(len(w) - k + 1 if k and item is not None else 0):
            wins.setdefault(tuple(w[i : i + k]), set()).add(str(item))
    out = []
    for t in texts:
        w, hit, found = re.findall(pattern, fold(t)), set(), set()
        for k in range(1, 11):
            for i in range(len(w) - k + 1):
                if own := wins.get(tuple(w[i : i + k])):
                    hit.update(range(i, i + k))
                    found |= own
        out.append((len(w), len(hit), sorted(found)))
    return out


@pytest.mark.parametrize("limit", [1 << 20, 300])
def test_contamination_equals_brute_force(spark, limit):
    rng = random.Random(3)
    vocabulary = ["a", "b", "c", "É", "d9", "Zz"]
    items = [(i, " ".join(rng.choice(vocabulary) for _ in range(rng.choice([1, 4, 9, 10, 11, 25, 40])) )) for i in range(4, 30)]
    items += [(4, items[3][1]), (None, "b b b"), (77, None), (78, ", !"), (79, items[0][1])]
    texts = []
    for _ in range(60):
        w = [rng.choice(vocabulary + ["x", "y", "q"] * 3) for _ in range(rng.randrange(0, 60))]
        own = re.findall("[^ ]+", rng.choice(items[:26])[1])
        a = rng.randrange(len(own))
        at = rng.randrange(len(w) + 1)
        texts.append((", ".join(w[:at] + own[a : a + rng.randrange(5, 40)] + w[at:])))
    texts += texts[:3] + [None, "", "no words: !"]
    df = docs_of(spark, texts).unionByName(docs_of(spark, texts[:2]))
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = decontaminate.contamination(df, bench, limit).collect()
    want = brute_hits(texts, items)
    assert len(got) == len(texts) + 2
    for r in got:
        n, hit, found = want[r["doc_id"]]
        assert (r["n_words"], sum(s["end"] - s["begin"] for s in r["spans"]), r["items"]) == (n, hit, found)
    clean = decontaminate.clean(df, bench, limit)
    assert clean.schema == df.schema
    assert sorted(r["doc_id"] for r in clean.collect()) == sorted(r["doc_id"] for r in got if not r["spans"])
    assert decontaminate.contamination(df, bench.limit(0)).filter(F.size("items") > 0).count() == 0
    assert decontaminate.contamination(df.limit(0), bench).count() == 0


def test_contamination_of_odd_texts(spark, odd):
    bench = spark.createDataFrame([(1, "word " * 10)], "item_id long, text string")
    rows = {r["doc_id"]: r for r in decontaminate.contamination(odd, bench).collect()}
    assert len(rows) == len(ODD) + 1 and rows[6]["spans"][0]["end"] == 60_000 and not rows[4]["spans"]


# -- 8 -------------------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(queries.tokenizer_file("word_bpe_49k.json"))


@settings(max_examples=80, deadline=None, suppress_health_check=list(__import__("hypothesis").HealthCheck))
@given(st.lists(st.one_of(st.none(), st.text(alphabet="abSΣσ ÀÉ,.'!?sdvem re\n\t́ü1234<|>*%\xa0", max_size=60), st.just("<|endoftext|>a. it's,")), max_size=6))
def test_encoder_gives_the_tokenizers_ids(tokenizer, texts):
    encode = token_files.encoder(queries.tokenizer_file("word_bpe_49k.json"))
    for row, data, offsets in words.pieces(pa.array(texts, pa.string()), 64):
        ids, first = encode(data, offsets)
        for k in range(len(offsets) - 1):
            assert ids[first[k] : first[k + 1]].tolist() == tokenizer.encode(texts[row + k] or "", add_special_tokens=False).ids


def test_a_full_cache_changes_nothing(tokenizer, monkeypatch):
    monkeypatch.setattr(token_files, "_CACHE", 3)
    encode = token_files.Encoder(queries.tokenizer_file("word_bpe_49k.json"))
    for text in ("one two three, four.", "five six one two", "seven one, two three"):
        ids, _ = encode(np.frombuffer(text.encode(), np.uint8), np.array([0, len(text)]))
        assert ids.tolist() == tokenizer.encode(text, add_special_tokens=False).ids


def test_frames_are_independent_and_checked():
    import zstandard

    out = bytearray()
    w = token_files.FrameWriter(out.extend)
    held = [np.arange(n, dtype="<u4") for n in (0, 3, 300_000, 1, 270_000, 2)]
    for i, ids in enumerate(held):
        w.add(i, ids)
    assert w.close() == (6, sum(map(len, held)))
    reads = []

    def at(place, size):
        reads.append(size)
        return bytes(out[place : place + size])

    r = token_files.FrameReader(at, len(out))
    assert len(r.frames) == 3
    for i in (4, 0, 5, 2, 1, 3):
        assert r.ids(i).tolist() == held[i].tolist()
    plain = b"".join(h.tobytes() for h in held)  # any decoder skips the tables
    assert zstandard.ZstdDecompressor().stream_reader(bytes(out), read_across_frames=True).read() == plain
    out[int(r.places[1]) + 20] ^= 1
    with pytest.raises((ValueError, zstandard.ZstdError)):
        token_files.FrameReader(lambda p, s: bytes(out[p : p + s]), len(out)).ids(4)


def test_token_files_read_back(spark, odd, tokenizer, tmp_path):
    files = token_files.write(odd, queries.tokenizer_file("word_bpe_49k.json"), str(tmp_path / "ids"))
    got = sorted(map(tuple, token_files.read(files).collect()), key=lambda r: r[1])
    texts = [(None, "no id here at all"), *enumerate(ODD)]
    start = 0
    for (doc_id, text), r in zip(texts, got, strict=True):
        ids = [*tokenizer.encode(text or "", add_special_tokens=False).ids, 2]
        assert r == (doc_id, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)
    assert not [p for p in (tmp_path / "ids").iterdir() if p.name.startswith(".")]
    assert token_files.read(token_files.write(odd.limit(0), queries.tokenizer_file("word_bpe_49k.json"), str(tmp_path / "none"))).count() == 0


# -- 9 -------------------------------------------------------------------------------------------------------


def test_language_on_held_out_documents(spark, sf):
    d = sf.replace("0.001", "0.01")
    got = queries.op9_language(spark, d).join(spark.read.parquet(f"{d}/documents.parquet"), "doc_id").filter("held_out").toPandas()
    assert (got.lang_pred == got.lang).mean() > 0.98 and got.score.between(0, 1).all()


def test_language_backs_off(spark, odd):
    model = lang_id.build([("en", "the", 10), ("en", "thing", 3), ("de", "der", 9), ("de", "schrank", 2)])
    at = dict(zip(model.langs, model.word("schranken"), strict=True))
    assert at["de"] > at["en"] and not model.word("你").any()
    got = {r["doc_id"]: r for r in lang_id.predict(odd, model).collect()}
    assert len(got) == len(ODD) + 1
    assert [got[i]["lang_pred"] for i in (0, 1, 2, 8)] == ["und"] * 4 and got[0]["score"] == 0
    nothing = lang_id.train(odd.limit(0))
    assert {r["lang_pred"] for r in lang_id.predict(odd, nothing).collect()} == {"und"}


# -- 10 ------------------------------------------------------------------------------------------------------


def kept_by_hand(text):
    """Windows of the rule, one by one."""
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    chain = lambda hs: _chain(hs)

    def _chain(hs):
        seed = 42
        for h in hs:
            seed = xxhash.xxh64_intdigest((h & (1 << 64) - 1).to_bytes(8, "little"), seed)
        return signed(seed)

    tokens = [signed(xxhash.xxh64_intdigest(t.encode(), 42)) for t in re.findall(r"[^ \t\n\x0b\f\r]{1,16}", text)]
    g, s = fingerprint.GRAM, fingerprint.SPAN
    if len(tokens) < g:
        return None if tokens else []
    grams = [chain(tokens[i : i + g]) & fingerprint._HIGH for i in range(len(tokens) - g + 1)]
    out = []
    for i in range(max(1, len(grams) - s + 1)):
        window = grams[i : i + s]
        best = max(range(len(window)), key=lambda j: (-window[j], j))
        if (grams[i + best], i + best) not in out:
            out.append((grams[i + best], i + best))
    return out


def test_fingerprints_equal_brute_force(spark):
    rng = random.Random(8)
    texts = [" ".join(rng.choice(["aa", "b", "ccc", "é", "x" * 40]) for _ in range(n)) for n in (0, 1, 3, 4, 5, 13, 14, 60, 400)] + [None, "z" * 500]
    texts.append(texts[7])
    got = {r["doc_id"]: r for r in fingerprint.fingerprints(docs_of(spark, texts)).collect()}
    assert len(got) == len(texts)
    for i, t in enumerate(texts):
        t, r = t or "", got[i]
        nxt = texts[i - 1 if i else len(texts) - 1] or ""
        edited = t[: len(t) - len(t) // 2] + nxt[: len(t) // 2]
        assert r["n_chars"] == len(t) and r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        want, other, after = (kept_by_hand(x) for x in (t, edited, nxt))
        if want is not None:
            assert r["fingerprint"] == ",".join(f"{h:X}:{p}" for h, p in want)
        if None not in (want, other, after):
            for name, b in (("near_edited", other), ("near_next", after)):
                x, y = {h for h, _ in want}, {h for h, _ in b}
                assert abs(r[name] - (len(x & y) / len(x | y) if x | y else 1.0)) < 1e-12
    assert got[7]["fingerprint"] == got[len(texts) - 1]["fingerprint"]


def test_shared_spans_share_a_hash(spark):
    rng = random.Random(4)
    span = [str(rng.random()) for _ in range(fingerprint.GRAM + fingerprint.SPAN - 1)]
    texts = [" ".join([str(rng.random()) for _ in range(rng.randrange(40))] + span + [str(rng.random()) for _ in range(rng.randrange(40))]) for _ in range(20)]
    rows = docs_of(spark, texts).select(fingerprint.hashes(fingerprint.winnowed(F.col("text"))).alias("h")).collect()
    for a in rows:
        assert set(a["h"]) & set(rows[0]["h"])


def test_unspaced_spans_share_hashes_at_any_offset(spark):
    rng = random.Random(5)
    scripts = ([chr(0x4E00 + i) for i in range(800)], [chr(0x0E01 + i) for i in range(46)], list("0123456789abcdef"), ["😀", "a"])
    some = lambda own, n: "".join(rng.choice(own) for _ in range(n))
    for own in scripts:
        span = some(own, 1000)
        got = fingerprint.fingerprints(docs_of(spark, [span, *(some(own, k) + span for k in (1, 5, 16, 17, 40))])).collect()
        assert min(r["near_next"] for r in got) > 0.85
    # A short span of one script inside long runs of another; the second has repetitions across its edges.
    for span in (some(scripts[0], 60), "d" * 20 + "".join(a + a + b for a, b in zip("efghijklmnopqrst", "0123456789abcdef", strict=True)) + "u" * 20):
        texts = [some("xyz", rng.randrange(17, 60)) + span + some("xyz", rng.randrange(17, 60)) for _ in range(20)] + ["dd" + span + "u"]
        rows = docs_of(spark, texts).select(fingerprint.hashes(fingerprint.winnowed(F.col("text"))).alias("h")).collect()
        inner = set.intersection(*(set(r["h"]) for r in rows))
        assert inner


def test_tokens_of_long_runs(spark):
    texts = ["aa b\n" + "c" * 16 + " " + "d" * 17 + " abcdefghijklmnopqq", "x" * 40]
    got = spark.createDataFrame([(t,) for t in texts], "t string").select(F.regexp_extract_all("t", F.lit(fingerprint._TOKEN), F.lit(1)).alias("k")).collect()
    run = "abcdefghijklmnopqq"
    assert got[0]["k"] == ["aa", "b", "c" * 16, "d" * 16, "d", *(run[i : i + 5] for i in range(16)), "qq"]
    assert got[1]["k"] == ["x" * 16, "x" * 16, "x" * 8]


def test_fingerprints_of_odd_texts(spark, odd):
    rows = fingerprint.fingerprints(odd).collect()
    assert len(rows) == len(ODD) + 1
    assert fingerprint.fingerprints(odd.limit(0)).count() == 0
    assert fingerprint.fingerprints(docs_of(spark, ["only one"])).first()["edited_sha256"] == hashlib.sha256(b"onlyonly").hexdigest()


def test_fingerprints_use_no_python(spark, odd):
    rows = fingerprint.with_next(odd).withColumn("next_text", F.lead("text").over(fingerprint.order()))
    plan = rows.select(fingerprint.winnowed(F.col("text")).alias("k"))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


# -- pipeline ------------------------------------------------------------------------------------------------


def test_pipeline_keeps_clean_documents(spark, sf):
    import corpus_pipeline as cp

    d = sf
    docs = spark.read.parquet(f"{d}/documents.parquet")
    good = cp.good(spark, docs, d)
    assert good.schema == docs.schema
    once = cp.distinct(spark, good.unionByName(good.limit(3)), d)
    kept = near_dup.near_duplicates(good).filter("kept").select("doc_id")
    assert sorted(r["doc_id"] for r in once.select("doc_id").collect()) == sorted(r["doc_id"] for r in kept.collect())
    clean = cp.unseen(spark, once, d)
    hit = decontaminate.contamination(once, spark.read.parquet(f"{d}/benchmark.parquet")).filter(F.size("spans") > 0)
    assert clean.count() == once.count() - hit.count()
    mix = cp.mix(spark, clean, d)
    shares = mixing.shares(clean).agg(F.sum("taken")).first()[0]
    assert mix.agg(F.sum(mixing.n_words(F.col("text")))).first()[0] == shares
    out = cp.tokens(spark, mix, d)
    assert out.count() == mix.count()
    assert [n for n, _ in cp.STAGES][1] == "MinHash near-dedup" and len(cp.STAGES) == 5


def test_conversations_match_sql(spark, sf):
    import duckdb

    c = duckdb.connect()
    for t in ("conversations", "documents", "benchmark"):
        c.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    for name, sql in queries.oracle_sql().items():
        got = queries.queries()[name](spark, sf).toPandas()
        want = c.execute(sql).df()[got.columns]
        key = got.columns[0]
        a, b = (x.sort_values(key).reset_index(drop=True).astype(str) for x in (got, want))
        assert a.equals(b), name
