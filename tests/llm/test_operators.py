"""Each operator against a brute-force version on small fixtures: nulls, empty and very long texts, ties, repeated rows, empty tables, clashing columns."""

import collections
import hashlib
import pickle
import random
import re
import time
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridrounds.llm import bestfit_packing, bpe_words, html_blocks, interleaved_media, jaccard_join, labelled, pii_bootstrap, quality_classifier, quality_rules, sharding, toxicity_chain, wordscan

WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega".split()
CLASHING = "key rep slot shard size label score length item bin cues x term virtual_slot class_id html".split()


def prose(n, seed):
    rng = random.Random(seed)
    return " ".join(rng.choice(WORDS) + str(rng.randrange(40)) for _ in range(n))


def odd_texts():
    base = prose(120, 1)
    near = " ".join(w if i != 60 else "changed" for i, w in enumerate(base.split()))
    return [
        None, "", "   \n\t ", "word", "a b c d", base, base, base + " ", near, prose(120, 2), prose(5000, 3), "x" * 50_000, "ha " * 300, "line one here\nline one here\n\n" + prose(60, 4),
        "é😀 naïve ﬁ İstanbul \u0085   x", 'call +1 (212) 555-7713 or a.b@c-d.org at 10.0.0.1, card 4111 1111 1111 1111 token = "abcdef0123456789abcdef0123456789"', "<|endoftext|> in text",
    ]


def documents(spark, texts=None, empty=False):
    """Documents with extra columns named like the operators' own."""
    rows = [] if empty else [(i, t) for i, t in enumerate(odd_texts() if texts is None else texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumns({"lang": F.lit("en"), "source": F.lit(None).cast("string"), "n_chars": F.length("text").cast("long")})
    return df.withColumns({c: F.lit(7) for c in CLASHING})


def words_of(text):
    return [w for w in re.split(r"[\x20\x09-\x0d]+", text or "") if w]


@pytest.fixture(scope="module")
def docs(spark):
    return documents(spark).cache()


@pytest.fixture(scope="module")
def none(spark):
    return documents(spark, empty=True)


# sharding ------------------------------------------------------------------
def test_sharding(docs):
    texts = odd_texts()
    rows = sharding.shard_documents(docs.union(docs.filter("doc_id = 5")), 8).collect()
    assert len(rows) == len(texts) + 1
    for r in rows:
        data = (texts[r.doc_id] or "").encode()
        assert (r["size"], r.text_crc32) == (len(data) + 1, zlib.crc32(data))
    by = collections.defaultdict(list)
    for r in rows:
        by[r.shard].append(r.slot)
    assert set(by) <= set(range(8)) and all(sorted(v) == list(range(len(v))) for v in by.values())


def test_sharding_balances_bytes_and_versions(spark, sf, tmp_path):
    rows = sharding.measured(spark.read.parquet(f"{sf}/documents.parquet"))
    loads = sharding.slot_bytes(rows)
    first = sharding.rebalance(sharding.initial_map(spark, 8), loads, 8)
    path = str(tmp_path / "maps")
    sharding.save_map(sharding.initial_map(spark, 8), path)
    sharding.save_map(first, path)
    stored = {r.virtual_slot: r.shard for r in sharding.load_map(spark, path).collect()}
    before = {r.virtual_slot: r.shard for r in sharding.load_map(spark, path, 0).collect()}
    assert len(stored) == sharding.SLOTS and set(stored.values()) == set(range(8))
    size = {r.virtual_slot: r.bytes for r in loads.collect()}
    total = collections.Counter()
    for s, b in size.items():
        total[stored[s]] += b
    assert max(total.values()) - min(total.values()) < max(size.values()) + 1
    assert sum(stored[s] != before[s] and s in size for s in stored) < len(size) / 2
    grown = sharding.rebalance(sharding.load_map(spark, path), loads, 9)
    assert {r.shard for r in grown.collect()} == set(range(9)) and grown.first().version == 2


def test_sharding_stores_its_map(spark, docs, tmp_path):
    path = str(tmp_path / "map")
    sharding.save_map(sharding.initial_map(spark, 4), path)
    first = {r.doc_id: (r.shard, r.map_version) for r in sharding.shard_documents(docs, 4, map_path=path).collect()}
    again = {r.doc_id: (r.shard, r.map_version) for r in sharding.shard_documents(docs, 4, map_path=path).collect()}
    assert {v for _, v in first.values()} == {1} and {v for _, v in again.values()} == {2}
    assert {i: s for i, (s, _) in first.items()} == {i: s for i, (s, _) in again.items()}  # loads that have not changed move nothing


def test_rows_without_ids_are_spread(spark):
    rows = spark.createDataFrame([(None, f"text {k % 300}") for k in range(600)], "doc_id long, text string")
    placed = sharding.shard_documents(rows, 4).collect()
    assert len({r.virtual_slot for r in placed}) > 250 and {r.shard for r in placed} == {0, 1, 2, 3}
    size = collections.Counter()
    for r in placed:
        size[r.shard] += r.size
    assert max(size.values()) - min(size.values()) < 60


def test_sharding_empty(none):
    assert sharding.shard_documents(none, 8).count() == 0


# near duplicates -----------------------------------------------------------
def shingles(text):
    w = words_of(text)
    return frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else frozenset()


def brute_links(texts):
    sets = [shingles(t) for t in texts]
    links, root = [0] * len(texts), list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if sets[i] and sets[j] and len(sets[i] & sets[j]) / len(sets[i] | sets[j]) >= 0.8:
                links[i] += 1
                links[j] += 1
                a, b = sorted((root[i], root[j]))
                root = [a if r == b else r for r in root]
    return links, root


def edited(base, changes, seed):
    rng, w = random.Random(seed), base.split()
    for _ in range(changes):
        w[rng.randrange(len(w))] = rng.choice(WORDS) + "!"
    return " ".join(w)


def test_jaccard_join_is_exact(spark, monkeypatch):
    monkeypatch.setattr(jaccard_join, "BLOCK_ROWS", 20)
    base = prose(150, 9)
    texts = odd_texts() + [edited(base, k % 7, k) for k in range(90)] + [base] * 5 + ["short text", "short text ", "short  text"]
    df = documents(spark, texts)
    links, root = brute_links(texts)
    found = jaccard_join.jaccard_join(df).collect()
    rows = {r.doc_id: r for r in found}
    assert len(found) == len(rows) == len(texts)
    assert [rows[i].class_id for i in range(len(texts))] == root
    assert [rows[i].n_links for i in range(len(texts))] == links
    assert all((rows[i].class_key == rows[j].class_key) == (root[i] == root[j]) for i in range(len(texts)) for j in range(i) if rows[i].class_key)
    pairs = jaccard_join.jaccard_pairs(df).collect()
    assert all(p.similarity >= 0.8 and p.a < p.b for p in pairs) and pairs
    assert len({(p.a, p.b) for p in pairs}) == len(pairs) == len({(p.key_a, p.key_b) for p in pairs})
    kept = jaccard_join.keep_one_of_each(df)
    assert kept.columns == df.columns and sorted(r.doc_id for r in kept.collect()) == sorted(set(root))


def test_jaccard_ids_play_no_part(spark):
    """Repeated ids with different texts, and null ids: nothing is lost, nothing is mixed up."""
    w, v = prose(60, 1), prose(60, 2)
    rows = [(1, w), (1, v), (2, v + " z"), (3, w + " q"), (None, w + " r"), (None, w + " s"), (None, "lonely words " + prose(20, 5)), (4, w), (4, w), (None, None), (None, "")]
    df = spark.createDataFrame([(i, t, k) for k, (i, t) in enumerate(rows)], "doc_id long, text string, key int")
    links, root = brute_links([t for _, t in rows])
    found = jaccard_join.jaccard_join(df).collect()
    seen = lambda x: sorted(x, key=str)
    assert seen((r.doc_id, r.n_links) for r in found) == seen((i, n) for (i, _), n in zip(rows, links))
    least = {r: min((i for (i, _), x in zip(rows, root) if x == r and i is not None), default=None) for r in root}
    assert seen((r.doc_id, r.class_id) for r in found) == seen((i, least[r]) for (i, t), r in zip(rows, root))
    assert len({r.class_key for r in found if r.class_key}) == len({r for r, (_, t) in zip(root, rows) if t})
    kept = [(r.doc_id, r.text) for r in jaccard_join.keep_one_of_each(df).collect()]
    classes = collections.Counter(r for (i, t), r in zip(rows, root) if (i, t) in kept)
    assert len(kept) == len(set(root)) and set(classes) == set(root)


def similar_pairs(texts):
    """Pairs of distinct word sequences at or above the limit, by an inverted index of shingles."""
    distinct = sorted({tuple(words_of(t)) for t in texts if words_of(t)})
    sets, holders, shared = [shingles(" ".join(w)) for w in distinct], collections.defaultdict(list), collections.Counter()
    for i, s in enumerate(sets):
        for g in s:
            holders[g].append(i)
    for have in holders.values():
        shared.update((a, b) for k, b in enumerate(have) for a in have[:k])
    return {p for p, n in shared.items() if n / (len(sets[p[0]]) + len(sets[p[1]]) - n) >= 0.8}


def test_jaccard_recall_on_given_documents(spark, sf):
    """The given table as it is, and with two edited versions of its longer texts: every pair at or above the limit is found."""
    texts = [r.text for r in spark.read.parquet(f"{sf}/../sf0.01/documents.parquet").orderBy("doc_id").collect()]
    assert jaccard_join.jaccard_pairs(documents(spark, texts)).count() == len(similar_pairs(texts)) > 0
    long = [t for t in texts if 60 <= len(words_of(t)) <= 600][:250]
    texts = long + [edited(t, max(1, len(words_of(t)) * k // 100), k) for k in (1, 2) for t in long]
    wanted, found = similar_pairs(texts), jaccard_join.jaccard_pairs(documents(spark, texts)).count()
    assert len(wanted) > 300 and found == len(wanted)


def test_forest_links_hold_together_what_is_similar(spark, monkeypatch):
    """A node over many tasks, and templates that share a third of their words: similar texts hang together, templates apart."""
    template = prose(70, 4)
    texts = [edited(prose(150, 9), k % 9, k) for k in range(300)] + [template + " " + prose(140, 100 + k) for k in range(200)]
    df = documents(spark, texts).repartition(7)
    _, classes = jaccard_join._classes(df, 5, 16)
    groups = jaccard_join.connected_components(jaccard_join.likely_links(classes, 4))
    sizes = sorted((r["count"] for r in groups.groupBy("component").count().collect()), reverse=True)
    assert sizes[0] >= classes.count() - 200 and sum(sizes[1:]) < 100
    links, root = brute_links(texts)
    rows = {r.doc_id: r for r in jaccard_join.jaccard_join(df).collect()}
    assert [rows[i].n_links for i in range(len(texts))] == links and [rows[i].class_id for i in range(len(texts))] == root


def test_jaccard_blocks(spark):
    """A group over several blocks gives the same links as in one."""
    base = prose(150, 9)
    texts = [edited(base, k % 5, k) for k in range(60)]
    members = documents(spark, texts).select(F.lit(0).cast("long").alias("component"), F.col("doc_id").alias("rep"), F.lit(1).cast("long").alias("copies"), F.length("text").cast("long").alias("chars"), "text")
    count = lambda size: {r.rep: r.n for r in jaccard_join.verified(jaccard_join.in_blocks(members, size)).groupBy("rep").agg(F.sum("links").alias("n")).collect()}
    assert count(1000) == count(13) == {i: n for i, n in enumerate(brute_links(texts)[0]) if n}


def test_prefix_is_shortened_to_the_target():
    depth = jaccard_join.prefix_depth(16, 8, 0.8, 0.9995)
    assert jaccard_join.expected_recall(depth, 16, 0.8) >= 0.9995 > jaccard_join.expected_recall(depth + 1, 16, 0.8)


def test_jaccard_empty(none, spark):
    assert jaccard_join.jaccard_join(none).count() == 0
    assert jaccard_join.jaccard_join(documents(spark, [None, "", " "])).filter("n_links = 0").count() == 3


# quality rules -------------------------------------------------------------
def brute_rules(text):
    w = words_of(text)
    longest = [0] * len(w)
    for m in range(1, len(w)):
        c = collections.Counter(tuple(w[i : i + m]) for i in range(len(w) - m + 1))
        hit = [i for i in range(len(w) - m + 1) if c[tuple(w[i : i + m])] > 1]
        for i in hit:
            longest[i] = m
        if not hit:
            break
    three = {i + k for i, x in enumerate(longest) if x >= 3 for k in range(3)}
    spans = {i + k for i, x in enumerate(longest) if x >= 8 for k in range(x)}
    lines, seen = 0, set()
    for line in (text or "").split("\n"):
        if words_of(line):
            lines += line in seen
            seen.add(line)
    return len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text or ""), lines, len(three), len(spans), max(longest, default=0)


def test_quality_rules(docs):
    texts = odd_texts()
    rows = quality_rules.quality_rules(docs).collect()
    assert len(rows) == len(texts)
    for r in rows:
        found = (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.covered_words, r.longest_repeat)
        if len(words_of(texts[r.doc_id])) < 1000:
            assert found == brute_rules(texts[r.doc_id]), texts[r.doc_id]
        assert r.base_failed == (r.n_words < 50 or 100 * r.n_repeat_words > 50 * r.n_words)
        assert not (r.kept and r.base_failed)
    kept = {r.doc_id for r in rows if r.kept}
    assert 5 in kept and 12 not in kept
    assert {r.doc_id for r in quality_rules.keep_documents(docs).collect()} == kept


def test_repeated_passage_is_rejected(spark):
    passage = prose(60, 31)
    text = passage + " " + prose(40, 32) + " " + passage
    r = quality_rules.quality_rules(documents(spark, [text])).first()
    assert r.longest_repeat == 60 and r.covered_words == 120 and not r.kept


def test_quality_rules_empty(none):
    assert quality_rules.quality_rules(none).count() == 0 and quality_rules.keep_documents(none).columns == none.columns


def test_words_agree_between_batches():
    texts = [t or "" for t in odd_texts()]
    alone = [wordscan.split([t]).hash.tolist() for t in texts]
    words = wordscan.split(texts)
    assert [words.hash[a:b].tolist() for a, b in zip(words.first, words.first[1:])] == alone


# pages ---------------------------------------------------------------------
PAGES = [
    (None, ""),
    ("", ""),
    ("<html><body><nav><a href=x>Menu</a></nav><article><h1>A &amp; B</h1><p>One <b>two</b>three<br>four</p><script>var t='</p>'</script><p>5 &lt; 6&nbsp;!</article><footer>&copy; me</footer></body>", "A & B One twothree four 5 < 6 !"),
    ("<div class='ad'>Buy</div><div class=\"post\"><p>" + "long text " * 20 + "</p><p>short</p></div><div id='comments'><p>" + "reader says " * 20 + "</p></div>", ("long text " * 20).strip() + " short"),
    ("<main><p>kept<aside>side</aside> on</p><form>name <input></form></main><p>outside the main part</p>", "kept on"),
    ("plain text only", "plain text only"),
    ("<p>open <div class='sidebar'>never closed <p>gone", "open"),
    ("<!-- <p>x</p> --><style>p{}</style><p>&#233;t&eacute; 1 > 0", "été 1 > 0"),
]


def test_pages(spark):
    rows = spark.createDataFrame([(i, f"u{i}", h) for i, (h, _) in enumerate(PAGES)], "page_id long, url string, html string").withColumn("text", F.lit("clash"))
    found = {r.page_id: r for r in html_blocks.extract_pages(rows).collect()}
    assert [found[i].text for i in range(len(PAGES))] == [t for _, t in PAGES]
    assert all(found[i].n_chars == len(found[i].text) for i in found)
    assert html_blocks.extract_pages(rows.limit(0)).count() == 0


def test_surge_and_dive_decide_within_a_marked_article():
    body, gap = "<p>" + "long text " * 20 + "</p>", "<div></div>" * 3
    page = f"<article><h1>A heading of some length</h1>{gap}{body}{gap}<p>Like</p></article><p>{'outside ' * 20}</p>"
    assert html_blocks.main_text(page) == "A heading of some length " + ("long text " * 20).strip()


@pytest.mark.parametrize("unit", ["<script ", "<a x", '<a "', "<a '>\"", "<!--", "<![CDATA[", "</a ", "<svg>", "<a class='", "<p title=\"x' ", "&#", "<div>", "<"])
def test_a_bad_page_takes_linear_time(unit):
    page = "<p>" + "real text " * 20 + "</p>" + unit * ((1 << 20) // len(unit))
    began = time.perf_counter()
    found = html_blocks.main_text(page)
    interleaved_media.interleave(page)
    assert found.startswith("real text real text") and time.perf_counter() - began < 4


def test_every_given_page_is_decided_by_lines(spark, sf, monkeypatch):
    decided, kept = [], html_blocks.kept_lines
    monkeypatch.setattr(html_blocks, "kept_lines", lambda *a: decided.append(1) or kept(*a))
    for page in [r.html for r in spark.read.parquet(f"{sf}/pages.parquet").select("html").collect()]:
        decided.clear()
        marked = " ".join(text for text, inside in html_blocks.lines_of(page) if inside and text)
        assert html_blocks.main_text(page) == marked and decided


def test_surge_and_dive():
    keep = html_blocks.kept_lines([5, 0, 0, 0, 60, 10, 0, 70, 0, 0, 0, 4])
    assert keep == [False, False, False, False, True, True, True, True, False, False, False, False]


# byte pairs ----------------------------------------------------------------
def test_bpe_equals_the_library(docs):
    from tokenizers import Tokenizer

    path = bpe_words.tokenizer_path("word_bpe_49k.json")
    library, texts = Tokenizer.from_file(path), odd_texts()
    rows = bpe_words.encode_documents(docs, path, with_ids=True).collect()
    assert len(rows) == len(texts)
    for r in rows:
        ids = library.encode(texts[r.doc_id] or "", add_special_tokens=False).ids
        decoded = library.decode(ids, skip_special_tokens=False)
        assert (r.ids, r.decoded, r.n_tokens) == (ids, decoded, len(ids))
        assert r.ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest() and r.decoded_sha256 == hashlib.sha256(decoded.encode()).hexdigest()


def test_bpe_splits_as_the_library():
    vocab = bpe_words.vocabulary(bpe_words.tokenizer_path("word_bpe_49k.json"))
    rng = random.Random(3)
    usual = list("''''streveldm 0195.\t\n!?aéÉİȺ_²½ªʼ\u00a0\u0085\u2019€")
    others = usual + ["\u0301", "\u0307", "Σ", "ς", "Я", "ж", "中", "文", "😀", "👍🏽", "ﬁ", "\u1e9e", "\u0130", "\u3000", "ϓ", "\u0344", "\u212b", "<|endoftext|>", "<|startoftext|>", "<|", "한"]
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randrange(14))) for alphabet in (usual, others) for _ in range(3000)]
    assert 1000 < sum(map(vocab.is_plain, texts)) < 4000
    words, joined = bpe_words.split_words(texts, vocab)
    for t, a, b in zip(texts, words.first, words.first[1:]):
        ids = [i for found in vocab.encode([joined[s : s + k] for s, k in zip(words.start[a:b], words.length[a:b])]) for i in found]
        assert ids == vocab.library.encode(t, add_special_tokens=False).ids, t


@pytest.mark.parametrize("most", [0, 30])
def test_bpe_rare_words_come_back_by_position(docs, most):
    path = bpe_words.tokenizer_path("word_bpe_49k.json")
    again = docs.union(docs.filter("doc_id in (5, 9)"))
    again = again.unionByName(docs.filter("doc_id = 1").withColumn("text", F.lit("2")))  # a text like an id
    again = again.unionByName(docs.filter("doc_id = 2").withColumn("doc_id", F.lit(None).cast("long")))
    found, wanted = (sorted(map(str, bpe_words.encode_documents(again, path, most=m).collect())) for m in (most, bpe_words.HOT_WORDS))
    assert found == wanted and len(found) == len(odd_texts()) + 4


def test_bpe_encodes_each_distinct_word_once(spark, docs):
    path = bpe_words.tokenizer_path("word_bpe_49k.json")
    counted = {r.word: r.n for r in bpe_words.frequent_words(docs, path).collect()}
    assert counted["ha"] == 300 and min(counted.values()) >= 2
    hot = bpe_words.hot_words(docs, path, bpe_words.piece_table(spark, path), most=30)
    rare = [r.word for r in bpe_words.rare_words(bpe_words._marked(docs, spark.sparkContext.broadcast(hot), path, "text"), path).collect()]
    known = set(hot.state[0].split("\n"))
    vocab = bpe_words.vocabulary(path)
    words, joined = bpe_words.split_words([t or "" for t in odd_texts()], vocab)
    every = {joined[a : a + n] for a, n in zip(words.start, words.length)}
    assert 0 < len(known) <= 30 and len(rare) == len(set(rare)) and not known & set(rare) and known | set(rare) == every
    again = pickle.loads(pickle.dumps(hot))
    assert (again.hashes == hot.hashes).all() and (again.ids == hot.ids).all() and (again.decoded == hot.decoded).all()


def test_bpe_words_with_one_hash_are_told_apart():
    vocab = bpe_words.vocabulary(bpe_words.tokenizer_path("word_bpe_49k.json"))
    hot = bpe_words.HotWords(["one", "two"], [b"\1\0", b"\2\0"], ["one", "two"], vocab.kind)
    words, _ = bpe_words.split_words(["one six two"], vocab)
    words.hash[1] = words.hash[0]
    assert hot.numbers_of(words).tolist() == [1, 0, 2]


@pytest.mark.parametrize("top", [1, 127, 128, 16383, 16384, 400_000])
def test_bpe_packing_round_trip(top):
    numbers = np.random.default_rng(top).integers(0, top + 1, 5000)
    numbers[:2] = 0, top
    assert (bpe_words.unpack(bpe_words.pack(numbers)) == numbers).all() and not len(bpe_words.unpack(bpe_words.pack(numbers[:0])))


def test_bpe_decoding_join(spark, docs):
    path = bpe_words.tokenizer_path("word_bpe_49k.json")
    encoded = bpe_words.encode_documents(docs.filter("doc_id in (1, 5, 9)"), path, with_ids=True)
    assert {r.doc_id: r.decoded for r in bpe_words.decode_ids(encoded, bpe_words.piece_table(spark, path)).collect()} == {r.doc_id: r.decoded for r in encoded.collect()}


def test_bpe_empty(none):
    assert bpe_words.encode_documents(none, bpe_words.tokenizer_path("word_bpe_49k.json")).count() == 0


# personal data -------------------------------------------------------------
PLAIN = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
HARD = [
    "x@y.com_z@w.org a@b.c@d.e x@y.com.z@w.org", "1.2.3.4.5.6.7.8 999.1.1.1 1.2.3.256 01.002.3.4 1.2.3 1.2.3.4", "4111 1111 1111 1111 4111-1111-1111-1111x 411111111111111111111111111 4111111111111111",
    "+1 (017) 555-7713 +1+22 333 4444 +12 +1 2345678901234567 +49.30.1234567-", "é😀 a.b@c-d.e 😀 1.2.3.4", "4 1 1 1 1 1 1 1 1 1 1 1 1 1 1 1 and 4111  1111", "٣٣ 1.2.3.4٣", "a@b a@b. a@b.c.", "5" * 40,
]


def luhn(number):
    total = 0
    for i, c in enumerate(reversed(number)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def brute_spans(text):
    out = []
    for kind, pattern in PLAIN.items():
        for m in re.finditer(pattern, text or ""):
            digits = re.sub("[^0-9]", "", m.group())
            if kind == "ip" and any(int(p) > 255 for p in m.group().split(".")) or kind == "card" and not (16 <= len(digits) <= 19 and luhn(digits)) or kind == "phone" and not 8 <= len(digits) <= 15:
                continue
            out.append(f"{kind}:{m.start()}:{m.end()}")
    return out


def test_personal_data(spark):
    texts = odd_texts() + HARD
    rows = pii_bootstrap.find_personal_data(documents(spark, texts)).collect()
    assert len(rows) == len(texts)
    for r in rows:
        spans = brute_spans(texts[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(",".join(spans).encode()).hexdigest(), texts[r.doc_id]
        assert r.n_email == sum(s.startswith("email") for s in spans) and r.n_phone == sum(s.startswith("phone") for s in spans)
        assert [s for s in r.spans.split(",") if s and not s.startswith("identifier")] == spans


def test_long_runs_do_not_overflow(spark):
    text = "5" * 20_000 + " " + "1-" * 5000 + "a@b" + ".c" * 6000 + " " + "a.b" * 20_000
    r = pii_bootstrap.find_personal_data(documents(spark, [text])).first()
    assert r.n_email == 1 and r.n_card == 0


def test_cues_find_unseen_identifiers(spark):
    key = lambda i: hashlib.md5(str(i).encode()).hexdigest()
    texts = [f'some words token = "{key(i)}" more' for i in range(12)] + ['and token = "short99x" here', "note: plain word follows", "level = 12345678 is no secret"] + [f"level = {w}" for w in WORDS]
    rows = {r.doc_id: r.spans for r in pii_bootstrap.find_personal_data(documents(spark, texts)).collect()}
    at = texts[12].index("short99x")
    assert rows[12] == f"identifier:{at}:{at + 8}" and rows[0].startswith("identifier:") and not rows[13] and not rows[14]
    masked = {r.doc_id: r.text for r in pii_bootstrap.mask_documents(documents(spark, [*texts, HARD[0], None])).collect()}
    assert masked[12] == 'and token = "<IDENTIFIER>" here' and masked[13] == texts[13]
    assert masked[len(texts)] == "<EMAIL><EMAIL> <EMAIL>@d.e <EMAIL>@w.org" and masked[len(texts) + 1] is None


def test_patterns_are_induced_from_seeds(spark):
    """Contexts without any sign of assignment are learned from mails and keys, and find instances that have no form; the rest is left alone."""
    texts = [f"please write to member {w}{i}@mail.org today" for i, w in enumerate(WORDS[:9])] + [f"his badge (no {hashlib.md5(str(i).encode()).hexdigest()}) was found" for i in range(9)]
    texts += ["please write to member u55512 today", "his badge (no 77-12-aa9) was found", "it cost about 123456 crowns", "chapter 1234567 ends"] + [f"about {10_000_000 + i} people" for i in range(9)]
    df = documents(spark, texts)
    _, patterns, _ = pii_bootstrap.learned(df)
    names = {r.pattern for r in patterns.collect()}
    assert {"1:member ", "2:to member ", "1:no ", "s:no _)"} <= names and not any("about" in n or "chapter" in n for n in names)
    rows = {r.doc_id: r.spans for r in pii_bootstrap.find_personal_data(df).collect()}
    for i, value in ((18, "u55512"), (19, "77-12-aa9")):
        at = texts[i].index(value)
        assert rows[i] == f"identifier:{at}:{at + len(value)}"
    assert not any(rows[i] for i in range(20, len(texts)))
    masked = {r.doc_id: r.text for r in pii_bootstrap.mask_documents(df).collect()}
    assert masked[18] == "please write to member <IDENTIFIER> today" and masked[0] == "please write to member <EMAIL> today" and masked[20] == texts[20]


def test_equal_patterns_by_brute_force(spark):
    """Scores of the whole graph against a plain loop."""
    rng = random.Random(4)
    texts = [" ".join(f"{rng.choice(WORDS)} {rng.choice(['=', ':', ''])} {rng.choice([hashlib.md5(str(rng.random()).encode()).hexdigest(), str(rng.randrange(10**6, 10**7)), 'a%d@b.org' % rng.randrange(99)])}," for _ in range(4)) for _ in range(60)]
    found = pii_bootstrap.located(documents(spark, texts)).cache()
    graph = {}
    for r in found.collect():
        spans = [(s.start, s.stop) for k in PLAIN for s in r[k]]
        for c in r.instances:
            assert texts[r.doc_id][c.start : c.stop] == c.value
            seed = bool(re.fullmatch(r"(?=.*[0-9])(?=.*[A-Za-z])[A-Za-z0-9+/_-]{32,}", c.value)) or any(a < c.stop and c.start < b for a, b in spans)
            for p in c.patterns:
                graph[p, c.value] = max(graph.get((p, c.value), False), seed)
    sure = {k: float(v) for k, v in graph.items()}
    for k in range(3):
        by = collections.defaultdict(list)
        for (p, _), v in sure.items():
            by[p].append(v)
        score = {p: sum(v) / (len(v) + 1) for p, v in by.items()}
        best = {}
        for p, v in graph:
            if score[p] >= 0.375:
                best[v] = max(best.get(v, 0), score[p])
        sure = {(p, v): 1.0 if seed else best.get(v, 0.0) for (p, v), seed in graph.items()}
    wanted = {p: round(x, 9) for p, x in score.items() if x >= 0.75}
    assert {r.pattern: round(r.score, 9) for r in pii_bootstrap.bootstrap(found).collect()} == wanted and wanted


def test_many_instances_in_one_text(spark):
    text = " ".join(f"w{k} key-{k:06d}." for k in range(3000))
    row = pii_bootstrap.located(documents(spark, [text])).first()
    assert [text[c.start : c.stop] for c in row.instances] == [f"key-{k:06d}" for k in range(3000)]


def test_null_ids_are_masked(spark):
    key = lambda i: hashlib.md5(str(i).encode()).hexdigest()
    texts = [f'some words token = "{key(i)}" more' for i in range(12)]
    odd = ['and token = "short99x" here', "mail a.b@c-d.org now", 'and token = "short99x" here', "nothing here", None]
    docs = documents(spark, texts).select("doc_id", "text").union(spark.createDataFrame([(None, t) for t in odd], "doc_id long, text string"))
    spans = sorted(r.spans for r in pii_bootstrap.find_personal_data(docs).filter("doc_id is null").collect())
    assert spans == ["", "", "email:5:16", "identifier:13:21", "identifier:13:21"]
    masked = [r.text for r in pii_bootstrap.mask_documents(docs).filter("doc_id is null").collect()]
    assert collections.Counter(masked) == {'and token = "<IDENTIFIER>" here': 2, "mail <EMAIL> now": 1, "nothing here": 1, None: 1}


def test_personal_data_empty(none):
    assert pii_bootstrap.find_personal_data(none).count() == 0 and pii_bootstrap.mask_documents(none).columns == none.columns


# media ---------------------------------------------------------------------
def test_media(spark, docs):
    texts = odd_texts()
    again = docs.union(docs.filter("doc_id = 5")).union(docs.filter("doc_id = 9").withColumn("doc_id", F.lit(None).cast("long")))
    rows = interleaved_media.document_media(again).collect()
    assert len(rows) == len(texts) + 2
    for r in rows:
        text = texts[9 if r.doc_id is None else r.doc_id] or ""
        data = text.encode()
        payload = data.ljust(max(64, -(-len(data) // 64) * 64), b"\0")
        media = interleaved_media.to_media(data)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256) == (len(data), len(payload), hashlib.sha256(payload).hexdigest())
        assert (r.tail_crc32, r.media_bytes, r.media_sha256) == (zlib.crc32(payload[-64:]), len(media), hashlib.sha256(media).hexdigest())
        lines = [" ".join(x.split()) for x in text.split("\n") if x.split()]
        assert interleaved_media.from_media(media) == (len(data), payload) and (r.position, r.caption or "") == (len(lines), lines[0][:80].strip() if lines else "")
    assert {r.feature for r in rows if r.doc_id in (5, 6)} == {next(r.feature for r in rows if r.doc_id == 6)}


def test_documents_of_markup_are_read_as_html(spark):
    text = '<p>One &amp; two</p><figure><img src="x/aa"><figcaption>A cap</figcaption></figure><script>never closed'
    found = interleaved_media.document_sequence(text, "dd")
    assert [(e["position"], e["text"] or e["digest"], e["caption"]) for e in found] == [(0, "One & two", None), (1, "aa", "A cap"), (2, "dd", "One & two")]
    row = interleaved_media.document_media(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
    assert (row.position, row.caption, row.n_bytes) == (2, "One & two", len(text))


def test_a_payload_that_most_documents_share(spark, monkeypatch):
    from gridrounds import session

    monkeypatch.setattr(session, "HEAVY_ROWS", 3)
    rows = interleaved_media.document_media(documents(spark, ["same"] * 40 + [None] * 20 + ["a", "b"])).collect()
    assert sorted(r.doc_id for r in rows) == list(range(62)) and {r.n_bytes for r in rows[:62] if r.doc_id < 40} == {4}


def test_interleaving_keeps_positions_and_captions():
    page = '<p>First</p><figure><img src="m/aa"><img src="m/bb" alt="old"><figcaption>Both</figcaption></figure>text <img src="m/aa" alt="own"> end'
    found = [(e["position"], e["kind"], e["text"] or e["digest"], e["caption"]) for e in interleaved_media.interleave(page)]
    assert found == [(0, "text", "First", None), (1, "media", "aa", "Both"), (2, "media", "bb", "Both"), (3, "text", "text", None), (4, "media", "aa", "own"), (5, "text", "end", None)]
    assert interleaved_media.interleave(None) == []


def test_missing_payload_keeps_the_reference(spark):
    kind = f"doc_id long, sequence array<{interleaved_media.ELEMENT}>"
    rows = spark.createDataFrame([(1, interleaved_media.interleave('<img src="m/none"><p>x</p>'))], kind).select("doc_id", F.inline("sequence"))
    media = spark.createDataFrame([], interleaved_media.MEDIA)
    assert interleaved_media.resolve(rows, media).filter("n_bytes is null").count() == 2


def test_media_empty(none):
    assert interleaved_media.document_media(none).count() == 0


# classifiers ---------------------------------------------------------------
def auc(score, label):
    order = np.argsort(np.argsort(score))
    good = label == 1
    return (order[good].mean() - (good.sum() - 1) / 2) / max(1, (~good).sum())


def test_quality_classifier_held_out(spark):
    sf = "/root/testdata/sf0.01"
    d, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    rows = quality_classifier.classify(d, labels).join(labels, "doc_id").filter("held_out").toPandas()
    assert auc(rows["score"].to_numpy(), rows["quality"].to_numpy()) > 0.97
    assert rows["score"].between(0, 1).all() and (rows["predicted"] == (rows["score"] >= 0.3)).all()


def test_held_out_is_the_checksum(spark):
    rows = spark.range(50).select("id", labelled.held_out(F.col("id")).alias("h")).collect()
    assert all(r.h == (zlib.crc32(str(r.id).encode()) % 5 == 0) for r in rows)


def test_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.1"
    d, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    rows = toxicity_chain.detect(d, labels).join(labels.withColumnRenamed("toxic", "truth"), "doc_id").filter("held_out").toPandas()
    toxic = rows["truth"] == 1
    assert (rows["predicted"][toxic] == 1).mean() > 0.9 and (rows["predicted"][~toxic] == 1).mean() < 0.01


@pytest.mark.parametrize("operator", [quality_classifier.classify, toxicity_chain.detect])
def test_classifiers_on_odd_tables(spark, docs, none, operator):
    labels = spark.createDataFrame([(5, 1, 1), (6, None, None), (5, 1, 1), (999, 0, 0)], "doc_id long, quality int, toxic int")
    rows = operator(docs, labels).collect()
    assert len(rows) == len(odd_texts()) and all(0 <= r.score <= 1 for r in rows)
    same = {r.score for r in rows if r.doc_id in (5, 6)}
    assert len(same) == 1
    assert operator(none, labels).count() == 0
    assert operator(docs, labels.limit(0)).count() == len(rows)


def test_terms_of_a_fold_are_chosen_without_it(spark):
    """A term that marks toxic rows of one fold alone is an input for the other folds and for all, not for that one; every term is scored."""
    rng = random.Random(2)
    rows = [(int(k % 4 == 0), k % 5, prose(30, k) + (" venom" if k % 4 == 0 and k % 5 == 1 else "") + (" bile" if k % 4 == 0 else "") + f" w{rng.random()}") for k in range(400)]
    shares = toxicity_chain._share_table(spark.createDataFrame(rows, "label int, fold int, text string"))
    chosen = toxicity_chain.choose_terms(shares, [80] * 5, [20] * 5)
    term = lambda w: toxicity_chain.term_hashes([w])[0][0]
    assert [term("venom") in c for c in chosen] == [True, False, True, True, True, True] and all(term("bile") in c for c in chosen)
    by_hand = collections.Counter(t for label, fold, text in rows if label and fold == 1 for t in set(toxicity_chain.term_hashes([text])[0].tolist()))
    assert {r.term: r.t1 for r in shares.collect() if r.t1} == dict(by_hand)


def test_chain_uses_earlier_categories():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(400, 3))
    first = x[:, 0] > 0
    chain = toxicity_chain.Chain(x, {"poor": first, "unfit": first, "toxic": first ^ (x[:, 1] > 2)}, np.arange(400) % 5)
    assert [len(w) for _, w in chain.models] == [4, 5, 6]
    p = chain.predict(x)
    assert p.shape == (400, 3) and ((p[:, 0] > 0.5) == first).mean() > 0.95


# packing -------------------------------------------------------------------
def test_packing(docs):
    from tokenizers import Tokenizer

    texts = odd_texts()
    library = Tokenizer.from_file(bestfit_packing.tokenizer_path("byte_bpe_50k.json"))
    rows = bestfit_packing.pack_documents(docs.union(docs.filter("doc_id = 9"))).collect()
    pieces, bins = collections.defaultdict(list), collections.defaultdict(list)
    for r in rows:
        pieces[r.doc_id].append(r)
        bins[r.sequence_id].append((r.offset, r.length))
    assert set(pieces) == set(range(len(texts)))
    for doc, found in pieces.items():
        ids = np.array(library.encode(texts[doc] or "", add_special_tokens=False).ids + [0], "<u4")
        found = sorted({(r.piece, r.start, r.length, r.ids_crc32) for r in found})
        assert [p for p, *_ in found] == list(range(len(found))) and sum(n for *_, n, _ in found) == len(ids)
        for _, start, n, crc in found:
            assert crc == zlib.crc32(ids[start : start + n].tobytes())
        assert all(n == 2048 for *_, n, _ in found[1:]) and (len(ids) > 2048 or len(found) == 1)
    for places in bins.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= 2048


def test_best_fit_by_hand():
    bins, offsets = bestfit_packing.best_fit(np.array([6, 4, 5, 5, 10, 1]), 10)
    assert len(set(bins)) == 4 and sorted(zip(bins[[0, 1]], offsets[[0, 1]])) == [(0, 0), (0, 6)]
    assert bestfit_packing.cuts(5000) == [(0, 904), (904, 2048), (2952, 2048)] and bestfit_packing.cuts(2048) == [(0, 2048)]


def test_packing_rounds_merge(spark):
    rng = random.Random(3)
    lengths = [rng.randint(1, 2047) for _ in range(6000)]
    pieces = spark.createDataFrame([(i, n) for i, n in enumerate(lengths)], "doc_id long, length long").repartition(8)
    rows = bestfit_packing.pack(pieces, task_items=1500, fan_in=2).collect()
    fill = collections.Counter()
    for r in rows:
        fill[r.sequence_id] += r.length
    assert len(rows) == 6000 and max(fill.values()) <= 2048 and len(fill) <= 1.02 * -(-sum(lengths) // 2048)


def test_packing_merges_when_items_fill_every_task(spark, monkeypatch):
    rng = random.Random(5)
    lengths = [rng.randint(1, 2047) for _ in range(6000)]
    pieces = spark.createDataFrame(list(enumerate(lengths)), "doc_id long, length long")
    ran, packed = [], bestfit_packing.packed_round
    monkeypatch.setattr(bestfit_packing, "packed_round", lambda items, tasks, *a: ran.append(tasks) or packed(items, tasks, *a))
    rows = bestfit_packing.pack(pieces, task_items=1500, fan_in=2).collect()
    fill = collections.Counter()
    for r in rows:
        fill[r.sequence_id] += r.length
    assert ran == [4, 2, 1] and len(rows) == 6000 and max(fill.values()) <= 2048
    low = sorted(fill.values())[:2]
    assert sum(low) > 2048  # one task has met all that was open: no two sequences fit in one


def test_packing_empty(none):
    assert bestfit_packing.pack_documents(none).count() == 0


# all of them ---------------------------------------------------------------
PER_DOCUMENT = {
    "sharding": (lambda d: sharding.shard_documents(d), ["size", "text_crc32"]),
    "rules": (quality_rules.quality_rules, ["n_words", "n_repeat_words", "kept"]),
    "bpe": (lambda d: bpe_words.encode_documents(d, bpe_words.tokenizer_path("word_bpe_49k.json")), ["n_tokens", "ids_sha256"]),
    "personal": (pii_bootstrap.find_personal_data, ["n_email", "spans"]),
    "media": (interleaved_media.document_media, ["n_bytes", "media_sha256"]),
    "jaccard": (jaccard_join.jaccard_join, ["n_links", "n_copies"]),
    "quality": (lambda d: quality_classifier.classify(d, d.select(F.col("doc_id"), (F.col("doc_id") % 2).cast("int").alias("quality"))), ["score", "predicted"]),
    "toxicity": (lambda d: toxicity_chain.detect(d, d.select(F.col("doc_id"), (F.col("doc_id") % 2).cast("int").alias("toxic"), F.lit(1).alias("quality"))), ["score", "predicted"]),
}


@pytest.mark.parametrize("name", list(PER_DOCUMENT))
def test_null_and_repeated_ids(spark, name):
    """Ids name nothing: every row comes back, and its values depend on its text alone."""
    operator, values = PER_DOCUMENT[name]
    texts = [t for t in odd_texts() if t != "<|endoftext|> in text"] + [prose(20_000, 77)]
    rows = [(k, t) for k, t in enumerate(texts)] + [(None, t) for t in texts] + [(3, t) for t in texts[:9]]
    found = operator(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert len(found) == len(rows)
    shown = collections.Counter(str(tuple(r[v] for v in values)) for r in found)
    own = {r.doc_id: str(tuple(r[v] for v in values)) for r in found if r.doc_id is not None and r.doc_id != 3}
    wanted = collections.Counter(own[k] for k in own) + collections.Counter(own.get(k, "?") for k in range(len(texts))) + collections.Counter(own.get(k, "?") for k in range(9))
    wanted -= collections.Counter({"?": 9})
    assert sum((wanted - shown).values()) == 0


def test_packing_of_null_and_repeated_ids(spark):
    texts = [None, "", prose(40, 1), prose(3000, 2), prose(40, 1)]
    rows = [(k, t) for k, t in enumerate(texts)] + [(None, t) for t in texts] + [(3, t) for t in texts]
    found = bestfit_packing.pack_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    own = collections.Counter(r.ids_crc32 for r in found if r.doc_id is not None and r.doc_id != 3)
    everything = collections.Counter(r.ids_crc32 for r in found)
    assert all(everything[c] >= 3 * n for c, n in own.items())
    bins = collections.defaultdict(list)
    for r in found:
        bins[r.sequence_id].append((r.offset, r.length))
    for places in bins.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= 2048


def test_pages_without_ids(spark):
    rows = spark.createDataFrame([(None, None, "<p>" + "text here " * 20 + "</p>"), (None, "u", None), (1, None, ""), (1, "u", "<p>twice</p>"), (1, "u", "<p>twice</p>")], "page_id long, url string, html string")
    found = html_blocks.extract_pages(rows).collect()
    assert sorted(r.n_chars for r in found) == [0, 0, 5, 5, 199] and sum(r.page_id is None for r in found) == 2
