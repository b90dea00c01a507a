"""The corpus operators against brute force, the tokenizer library, DuckDB and their contracts; and the awkward inputs."""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from trigraph.llm import bpe_codec, common, exact_dedup, html_extract, merkle, mixing, near_dedup, quality, sharding, token_counts, toxicity, wordbpe

FIELDS = "doc_id long, text string, lang string, source string, n_chars long, kept string, size int, shard string"
LONG = "wörter und words, " * 3000
TEXTS = [None, "", " \t\n", "one", "One", "a b", "The quick brown fox jumps over the lazy dog", "the quick  brown fox jumps over the lazy DOG", LONG, LONG + "end", "It's <|endoftext|> here", "你好 世界 😀 ÅÉ Σας", "x\ny\r\nz\x1cq"]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(k, t, None if k % 5 == 0 else "en", None if k % 4 == 0 else f"s{k % 3}", None, "x", 1, "y") for k, t in enumerate(TEXTS)]
    rows += [(50, TEXTS[6], "en", "s1", 3, "x", 1, "y")] * 2 + [(None, "no id", None, None, None, None, None, None)]
    return spark.createDataFrame(rows, FIELDS).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], FIELDS)


@pytest.fixture(scope="module")
def library():
    return wordbpe.load(wordbpe.default_path()).library


def texts(df):
    return [(r.doc_id, r.text or "") for r in df.collect()]


def test_token_counts(docs, empty, library):
    expected = Counter((i, len(t.encode()), n := len(library.encode(t, add_special_tokens=False).ids), n > 2048) for i, t in texts(docs))
    assert Counter(map(tuple, token_counts.count_tokens(docs).collect())) == expected
    assert token_counts.count_tokens(empty).collect() == []


def test_codec(spark, docs, empty, library):
    expected = Counter()
    for i, t in texts(docs):
        ids = library.encode(t, add_special_tokens=False).ids
        back = library.decode(ids, skip_special_tokens=False)
        expected[i, len(ids), hashlib.sha256(struct.pack(f"<{len(ids)}I", *ids)).hexdigest(), hashlib.sha256(back.encode()).hexdigest()] += 1
    assert Counter(map(tuple, bpe_codec.encode_digests(docs).collect())) == expected
    assert bpe_codec.encode_digests(empty).collect() == []
    coded = bpe_codec.encode_texts(docs)
    assert {r.doc_id: r.text for r in bpe_codec.decode_ids(coded).collect()}[6] == library.decode(library.encode(TEXTS[6], add_special_tokens=False).ids, skip_special_tokens=False)


def test_trie_against_the_library(library):
    rng = np.random.default_rng(2)
    alphabet = list("aabcdeethinorsIİ'’ \t\x1c\x85\xa0éßΣς1½²好😀<|>!.#ﬁǅ")
    own, counter = bpe_codec.codec(wordbpe.default_path()), token_counts.Counter(wordbpe.default_path(), token_counts.whole_tokens(wordbpe.default_path()))
    for _ in range(3000):
        text = "".join(rng.choice(alphabet, rng.integers(0, 14)))
        ids = library.encode(text, add_special_tokens=False).ids
        assert own.encode([text])[0] == struct.pack(f"<{len(ids)}I", *ids) and counter.counts([text]) == [len(ids)]


def test_caches_may_be_forgotten(monkeypatch, library):
    monkeypatch.setattr(common, "MEMO_BYTES", 9_000)
    monkeypatch.setattr(common, "MEMO_WORD", 5)
    monkeypatch.setattr(bpe_codec, "PAIRS", 50)
    own = bpe_codec.Codec(wordbpe.default_path())
    for k in range(40):
        text = " ".join(f"word{k}{j} thing{j}" for j in range(12))
        ids = library.encode(text, add_special_tokens=False).ids
        assert own.encode([text])[0] == struct.pack(f"<{len(ids)}I", *ids)


def flat_likeness(one, other):
    """The likeness from the multisets of all pieces, or words, without a look at the tree."""
    if one == other:
        return 1.0
    a, b = merkle.Tree.of(one), merkle.Tree.of(other)
    x, y = (Counter(t[0].tolist()) for t in ((a.words, b.words) if a.words and b.words else (a.pieces, b.pieces)))
    return (x & y).total() / (x | y).total() if x and y else 0.0


def test_merkle(spark, docs, empty):
    order = sorted(((i, t) for i, t in texts(docs) if i is not None), key=lambda x: (-x[0], x[1])) + [(None, "no id")]
    found = defaultdict(list)
    for r in merkle.compare_with_next(docs).collect():
        found[r.doc_id].append(r)
    for k, (i, t) in enumerate(order):
        following = order[(k + 1) % len(order)][1]
        changed = merkle.edited(t, following)
        r = next(x for x in found[i] if x.edited_sha256 == hashlib.sha256(changed.encode()).hexdigest())
        assert r.n_chars == len(t) and r.fingerprint == str(merkle.Tree.of(t)) and r.edited_fingerprint == str(merkle.Tree.of(changed)) and str(merkle.Tree.parse(r.fingerprint)) == r.fingerprint
        assert r.near_edited == pytest.approx(flat_likeness(t, changed)) and r.near_next == pytest.approx(flat_likeness(t, following))
    assert sum(map(len, found.values())) == len(order) and merkle.compare_with_next(empty).collect() == []
    small, n = merkle.with_next(docs, rows_each=3)
    assert n > 2 and small.where("not ahead").count() == len(order) and small.where("ahead").count() >= n


def test_merkle_locates_edits():
    lines = [f"paragraph {k} has some words of its own {k * k}\n" for k in range(60)]
    one = merkle.Tree.of("".join(lines))
    lines[17] = "something else\n"
    other = merkle.Tree.of("".join(lines))
    assert [n for _, n in merkle.edits(str(one), str(other))] == [17] and merkle.edits(str(one), str(one)) == []
    assert 0.9 < merkle.likeness(str(one), str(other)) < 1 and merkle.likeness(str(one), str(one)) == 1
    assert len({str(merkle.Tree.of(x)) for x in ("a", "a\n", "\na", "a\n\n", "", "\n", "a\r\n", "a\r")}) == 8


PAGE = """<!DOCTYPE html><html><head><title>T</title><script>var a="<p>no</p>";</script></head><body>
<header><h1>Site</h1></header><nav><ul><li><a href=/x>Menu</a></ul></nav><div class="cookie-notice">We use cookies</div>
<div id=page class="wrap w12"><aside>side</aside><article class='post-%d'><h1>Title &amp; more</h1><p>First&nbsp;para
 with <b>bold</b> words.<p>Second &lt;one&gt;<br>after break<ul><li>item one<li>item two</ul><div class="ad">Buy</div><form>f<input></form></article>
<section class="comments"><p>reader says a lot of things here, more than all the rest of this page taken together, again and again</p></section></div><footer>&copy; foot</footer></body></html>"""


def test_html(spark):
    rows = [(k, f"http://h.example/{k}", PAGE % k) for k in range(4)] + [(9, None, None), (10, "x", ""), (11, "http://h.example/z", "<p>no article here"), (12, "http://u@h.example:80/q", "plain text &euro; only"), (0, "http://h.example/0", PAGE % 0)]
    found = defaultdict(list)
    for r in html_extract.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect():
        found[r.page_id].append((r.text, r.n_chars))
    main = "Title & more\nFirst para with bold words.\nSecond <one>\nafter break\nitem one\nitem two"
    assert found[0] == [(main, len(main))] * 2 and found[3] == [(main, len(main))]
    assert found[9] == found[10] == [("", 0)] and found[11][0][0] == "no article here" and found[12][0][0] == "plain text € only"
    assert html_extract.extract(spark.createDataFrame([], "page_id long, url string, html string")).collect() == []


@pytest.mark.parametrize("outer", ["article", "div class=post", "main"])
def test_article_with_inner_containers(outer):
    t = lambda word, n: (word + " ") * n
    inner = {
        "div": f"<div class=body><p>{t('body', 200)}</p></div>",
        "sections": f"<section class=s><p>{t('one', 75)}</p></section><section class=s><p>{t('two', 75)}</p></section>",
        "table": "<table>" + f"<tr><td>{t('cell', 20)}</td><td>{t('next', 20)}</td></tr>" * 9 + "</table>",
    }
    for name, part in inner.items():
        source = f"<html><body><div class=wrap><nav>menu</nav><{outer}><h1>Title</h1><p>{t('lead', 20)}</p>{part}<p>last words</p></{outer.split()[0]}><div class=other>{t('else', 8)}</div></div></body></html>"
        page = html_extract.Page(source)
        text = page.text(page.best()[0])
        assert text.startswith("Title\nlead") and text.endswith("last words") and "else" not in text, name
        assert html_extract.Page(source, measure=True).best()[0] == page.best()[0]


def test_given_pages(spark, sf_dir):
    import html

    pages = {r.page_id: r.html for r in common.table(spark, sf_dir, "pages").collect()}
    for r in html_extract.op5_host_path_extraction(spark, sf_dir).collect():
        inner = re.search(r"<article>(.*)</article>", pages[r.page_id], re.S)[1]
        blocks = [" ".join(html.unescape(re.sub(r"</?b>", "", x)).split()) for x in re.split(r"<(?:/?p|/?h1|br)>", inner)]
        assert r.text == "\n".join(x for x in blocks if x) and r.n_chars == len(r.text)


def test_sharding(spark, docs, empty, sf_dir, tmp_path):
    for df, size in ((docs, 1 << 10), (common.table(spark, sf_dir, "documents"), 1 << 16)):
        done = sharding.shuffled(df, 16, bucket_bytes=size)
        assert done.columns[: len(df.columns)] == df.columns
        shard, slot = done.columns[-2:]
        rows = done.collect()
        slots = defaultdict(list)
        for r in rows:
            slots[r[shard]].append(r[slot])
        assert len(rows) == df.count() and max(map(len, slots.values())) - min([len(x) for x in slots.values()] + [0] * (len(slots) < 16)) <= 1
        assert all(sorted(x) == list(range(len(x))) for x in slots.values())
        again = sharding.shuffled(df.repartition(5), 16, bucket_bytes=size).collect()
        key = lambda r: (r.doc_id is None, r.doc_id, r.text or "", r[shard], r[slot])
        assert [key(r) for r in sorted(rows, key=key)] == [key(r) for r in sorted(again, key=key)]
    got = {r.doc_id: r for r in sharding.op6_external_shuffle(spark, sf_dir).collect()}
    for i, t in texts(common.table(spark, sf_dir, "documents")):
        assert (got[i].size, got[i].text_crc32, got[i].law, got[i].grown_shard) == (len(t.encode()) + 1, zlib.crc32(t.encode()), "rows", None)
    assert sharding.shuffled(empty).collect() == []
    sharding.write_shards(common.table(spark, sf_dir, "documents"), str(tmp_path / "shards"), 4)
    written = sorted((r.shard, r.slot, r.doc_id) for r in spark.read.parquet(str(tmp_path / "shards")).collect())
    assert written == sorted((r.shard, r.slot, r.doc_id) for r in sharding.shuffled(common.table(spark, sf_dir, "documents"), 4).collect())


def test_sharding_of_a_row_repeated(spark, monkeypatch):
    monkeypatch.setattr(sharding, "REPEATED", 50)
    frame = spark.createDataFrame([(k if k % 3 else 0, f"text {k}" if k % 3 else "again and again") for k in range(900)], "doc_id long, text string").repartition(4)
    for turn in range(2):
        rows = sharding.shuffled(frame, 4, bucket_bytes=1 << 9).collect()
        assert sorted((r.shard, r.slot) for r in rows) == [(k, j) for k in range(4) for j in range(225)]
        assert Counter((r.doc_id, r.text) for r in rows) == Counter(map(tuple, frame.collect()))
        spread = Counter(r.slot // 25 for r in rows if r.doc_id == 0)
        assert len(spread) == 9 and max(spread.values()) < 70  # a third of all rows, everywhere


def components(rows, width, percent):
    sets = []
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t))
        sets.append((i, frozenset(tuple(w[k : k + width]) for k in range(max(1, len(w) - width + 1))) if w else frozenset()))
    root = {i: i for i, _ in rows}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, (i, x) in enumerate(sets):
        for j, y in sets[:k]:
            if x and y and 100 * len(x & y) >= percent * len(x | y):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return {i: (len(x), find(i)) for i, x in sets}


def test_near_dedup(spark, docs, empty):
    rng = np.random.default_rng(5)
    base = [" ".join(f"w{x}" for x in rng.integers(0, 3000, n)) for n in (30, 80, 200, 400)]
    rows = [(k, t) for k, t in enumerate(x or "" for x in TEXTS)]
    for t in base:
        for _ in range(12):
            words = t.split()
            for at in rng.integers(0, len(words), rng.integers(0, max(2, len(words) // 12))):
                words[at] = f"z{rng.integers(0, 99)}"
            rows.append((len(rows), " ".join(words)))
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    for width, percent in ((3, 85), (5, 80)):
        found = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.groups(frame, width, percent).collect()}
        assert found == components(rows, width, percent)
    assert near_dedup.groups(empty).collect() == []
    odd = near_dedup.groups(docs).collect()
    assert len(odd) == docs.count() and [r.component_id for r in odd if r.doc_id is None] == [None]
    assert {r.component_id for r in odd if r.doc_id in (6, 7, 50)} == {6}


@pytest.mark.parametrize("block", [2, 4])
def test_blocks_of_long_lists(spark, monkeypatch, block):
    monkeypatch.setattr(near_dedup, "BLOCK", block)
    monkeypatch.setattr(near_dedup, "MANY", block)
    rng = np.random.default_rng(6)
    words = [f"w{x}" for x in range(60)]
    rows = []
    for k in range(30):
        own = words[:]
        for at in rng.integers(0, 60, 3):
            own[at] = f"z{k}"
        rows.append((k, " ".join(own)))
    found = {r.doc_id: r.component_id for r in near_dedup.groups(spark.createDataFrame(rows, "doc_id long, text string"), 3, 70).collect()}
    assert found == {i: c for i, (_, c) in components(rows, 3, 70).items()}


def test_second_postings_lose_no_pair(spark, monkeypatch):
    rng = np.random.default_rng(16)
    words = [f"w{x}" for x in range(90)]
    texts = []
    for k in range(30):
        own = words[:]
        for at in rng.integers(0, 90, int(rng.integers(1, 7))):
            own[at] = f"z{rng.integers(0, 40)}"
        texts.append((k, " ".join(own)))
    frame = spark.createDataFrame(texts, "doc_id long, text string")
    rows = near_dedup.signatures(frame, 2).cache()
    sets = near_dedup.full_sets(frame, rows.select("doc_id", F.col("doc_id").alias("rep"), "digest"), 2).cache()
    posted = near_dedup.prefix_postings(near_dedup.postings(rows), near_dedup.least_matches(0.8)).cache()
    own = posted.groupBy("doc_id").agg(F.collect_list(F.when(~F.col("extra"), F.col("key"))).alias("keys"), F.collect_list("key").alias("wide"))
    members = posted.where("not extra").select("key", "doc_id", F.col("doc_id").alias("component"))
    found = {}
    for block in (2, 10**6):
        monkeypatch.setattr(near_dedup, "BLOCK", block)
        monkeypatch.setattr(near_dedup, "MANY", block)
        pairs = near_dedup.across(members, sets.select("doc_id", "n_shingles", "marks").join(own, "doc_id"), 80)
        assert pairs.count() == pairs.distinct().count()
        found[block] = {tuple(r) for r in near_dedup.confirmed(pairs, sets, 80).collect()}
    own_sets = {r.doc_id: frozenset(np.frombuffer(r.shingles, np.uint64).tolist()) for r in sets.collect()}
    every = {(a, b) for a in own_sets for b in own_sets if a < b and 100 * len(own_sets[a] & own_sets[b]) >= 80 * len(own_sets[a] | own_sets[b])}
    assert found[2] == found[10**6] == every and len(every) > 25


def test_exact_dedup(spark, docs, empty):
    rows = texts(docs)
    groups = defaultdict(list)
    for i, t in rows:
        groups[re.sub(r"[\x20\x09-\x0D]", "", t)].append((i, t))
    expected = Counter()
    for content, members in groups.items():
        keep = min(members, key=lambda x: (-len(x[1]), x[0] is None, x[0] or 0))[0]
        expected.update((i, keep, len(members), i == keep, hashlib.sha256(content.encode()).hexdigest()) for i, _ in members)
    assert Counter(map(tuple, exact_dedup.membership(docs).collect())) == expected
    assert Counter(map(tuple, exact_dedup.membership(docs, digest=lambda c: F.lit("same")).select("doc_id", "keep_id", "group_size", "kept", "text_sha256").collect())) == expected
    assert exact_dedup.membership(empty).collect() == []


def test_exact_dedup_oracle(spark, sf_dir):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{sf_dir}/documents.parquet'")
    found = con.execute(exact_dedup.ORACLE)
    names = [x[0] for x in found.description]
    ours = exact_dedup.op8_exact_dedup(spark, sf_dir)
    assert sorted(map(tuple, ours.select(*names).collect())) == sorted(found.fetchall())


def shared_out(sizes, weights, most, total):
    """Targets by bisection on the level of the water."""
    low, high = 0.0, 1e18
    for _ in range(300):
        level = (low + high) / 2
        low, high = (level, high) if sum(min(most * z, level * w) for z, w in zip(sizes, weights, strict=True)) < total else (low, level)
    return [min(most * z, high * w) for z, w in zip(sizes, weights, strict=True)]


@pytest.mark.parametrize("sizes", [[100, 100, 100], [10, 1000, 1000], [10, 20, 0, 7, 900, 3, 3, 3, 5000], [5], [0, 0], []])
def test_targets(spark, sizes):
    names = [None if k == len(sizes) - 1 else chr(0x61 + 7 * k) + "é" * (k % 2) for k in range(len(sizes))]
    compact = spark.createDataFrame([(n, z, 1) for n, z in zip(names, sizes, strict=True)], "source string, size long, n long")
    found, many = mixing.sources(compact, (5, 2, 1), 3, 1.0)
    rows = sorted(found.collect(), key=lambda r: r.number)
    assert [r.key for r in rows] == names and many >= len(sizes)
    assert [r.target for r in rows] == pytest.approx(shared_out(sizes, [(5, 2, 1)[k % 3] for k in range(len(sizes))], 3, sum(sizes)), rel=1e-9)


def test_tilts_by_bisection(spark):
    rng = np.random.default_rng(3)
    counts = [(k, int(z), int(rng.integers(1, 9))) for k in range(4) for z in np.unique(rng.integers(0, 400, 60))]
    size = [sum(z * n for i, z, n in counts if i == k) for k in range(4)]
    aims = [(k, size[k], size[k] * f, 90.0) for k, f in enumerate((0.2, 1.0, 2.5, 3.0))]
    found = mixing.tilts(spark.createDataFrame(counts, "number int, size long, n long"), spark.createDataFrame(aims, "number int, source_size long, target double, mean double"), True, 3)
    for r in found.collect():
        if r.number == 3:
            assert r.tilt == 1e6
            continue
        words = lambda t: sum(z * n * min(3, np.exp(min(50, t * z / 90.0))) for i, z, n in counts if i == r.number)
        low, high = -50.0, 50.0
        for _ in range(200):
            low, high = ((low + high) / 2, high) if words((low + high) / 2) < r.target else (low, (low + high) / 2)
        assert words(r.tilt) == pytest.approx(r.target, rel=1e-5) and r.tilt == pytest.approx(low, abs=1e-3)


def test_mixing_reruns_and_names(spark):
    rng = np.random.default_rng(4)
    names = ["target", "number", "mean", "blocks", "tilt", "source_size", "__key", "Size", "mix_rate", "of_tilt", "key"]
    rows = [(None, " ".join(["w"] * int(n)), f"s{k % 3}", *range(len(names))) for k, n in enumerate(rng.integers(1, 30, 400))]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, " + ", ".join(f"`{n}` int" for n in names))
    runs = [Counter((len(r.text), r.source) for r in mixing.mix(df.repartition(n)).collect()) for n in (1, 3, 7)]
    assert runs[0] == runs[1] == runs[2] and mixing.mix(df).columns == df.columns
    exact = [Counter(map(tuple, mixing.copies_of(df.repartition(n)).collect())) for n in (2, 5)]
    assert exact[0] == exact[1]


def test_mixing(spark, docs, empty, sf_dir):
    rows = mixing.op10_entropy_mixing(spark, sf_dir).collect()
    assert sorted(rows) == sorted(mixing.op10_entropy_mixing(spark, sf_dir).collect())
    source = {r.doc_id: r.source for r in common.table(spark, sf_dir, "documents").collect()}
    size, taken, target = Counter(), Counter(), {}
    for r in rows:
        size[source[r.doc_id]] += r.size
        taken[source[r.doc_id]] += r.taken
        target[source[r.doc_id]] = r.target
        assert r.taken <= 3 * r.size and (r.size == 0 or r.taken % r.size == 0)
    order = sorted(size, key=str.encode)
    assert [target[s] for s in order] == pytest.approx(shared_out([size[s] for s in order], [(5, 2, 1)[k % 3] for k in range(len(order))], 3, sum(size.values())))
    for s in order:
        assert taken[s] == pytest.approx(target[s], rel=0.03, abs=60)
    awkward = mixing.copies_of(docs).collect()
    assert len(awkward) == docs.count() and mixing.copies_of(empty).collect() == [] and mixing.mix(empty).count() == 0
    assert mixing.mix(docs).columns == docs.columns
    copies = Counter(r.doc_id for r in mixing.mix(docs).collect())
    assert all(copies[r.doc_id] == r.copies for r in awkward if r.doc_id != 50)


def test_rounding():
    rng = np.random.default_rng(1)
    sizes = np.sort(rng.integers(1, 500, 300))[::-1]
    rates = rng.uniform(0, 3, 300)
    copies = mixing.round_block(sizes, rates, 3, 0.0)
    assert copies.max() <= 3 and abs((copies * sizes).sum() - (rates * sizes).sum()) <= 5


def test_quality(spark, docs, empty):
    tables = {n: common.table(spark, "/root/testdata/sf0.1", n) for n in ("documents", "labels")}
    held = F.pmod("doc_id", F.lit(4)) == 0
    scored = quality.classify(tables["documents"].where(held), tables["labels"]).join(tables["labels"], "doc_id").select(F.col("quality_score").alias("s"), "quality").toPandas()
    model = quality.train(tables["documents"], tables["labels"].where(~held), labelled=2000, unlabelled=1500)
    fair = quality.scored(tables["documents"].where(held), model, "s").join(tables["labels"], "doc_id").select("s", "quality").toPandas()
    for frame in (scored, fair):
        right = (frame["s"] >= 0.5) == (frame["quality"] == 1)
        assert right.mean() > 0.95 and (frame["s"][frame["quality"] == 1] >= 0.5).mean() > 0.99
    odd = quality.classify(docs, tables["labels"].limit(0)).collect()
    assert len(odd) == docs.count() and {r.quality_score for r in odd} == {0.5}
    assert quality.classify(empty, tables["labels"]).collect() == []
    assert len(quality.classify(docs, spark.createDataFrame([(6, 1, 0), (3, 1, None), (None, 0, 0), (4, None, 0)], "doc_id long, quality int, toxic int")).collect()) == docs.count()


def test_quality_exchange_covers_all_rows(spark):
    rng = np.random.default_rng(8)
    good, bad = [f"clear{k}" for k in range(40)], ["ZZZ9", "$$$", "!!!", "77"]
    write = lambda words: " ".join(rng.choice(words, 40))
    rows = [(k, write(good if k % 2 else bad), "en", "seen") for k in range(5000)]
    rows += [(5000 + k, write(bad), "xx", "rare") for k in range(60)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").repartition(4).cache()
    labels = spark.createDataFrame([(k, k % 2) for k in range(100)], "doc_id long, quality int")
    models = quality.train(frame, labels).views
    name = quality.NAMES + zlib.crc32(b"rare") % quality.NAMES
    assert models[1].weights[name] < 0  # all rows of the source that no labelled row has were examples
    assert abs(quality.train(frame, labels, unlabelled=0).views[1].weights[name]) < 1e-9
    again = quality.train(frame, labels).views
    assert all((a.weights == b.weights).all() for a, b in zip(models, again, strict=True))


def test_toxicity(spark, docs, empty):
    documents, labels = (common.table(spark, "/root/testdata/sf0.1", n) for n in ("documents", "labels"))
    model = toxicity.fit_sample(documents, labels)
    found = toxicity.tag(documents.where(toxicity.held_out()), model).join(labels, "doc_id").toPandas()
    right = (found["score"] >= 0.5) == (found["toxic"] == 1)
    assert right.mean() > 0.97 and (found["score"][found["toxic"] == 0] < 0.5).mean() > 0.99 and found["score"].between(0, 1).all()
    text = "A quiet line of words.\nYou worthless idiot and moron, you clown said he."
    one = toxicity.tag(spark.createDataFrame([(1, text)], "doc_id long, text string"), model).first()
    assert one.score > 0.5 and "idiot" in [text[s.start : s.end] for s in one.spans]
    odd = toxicity.tag(docs, model).collect()
    assert len(odd) == docs.count() and all(r.score < 0.5 for r in odd) and toxicity.tag(empty, model).collect() == []
    assert {r.score for r in toxicity.tag(docs, toxicity.fit_sample(docs, labels.limit(0))).collect()} == {0.0}


def test_crf_marginals_match_enumeration():
    crf = toxicity.Crf({"bad": 3.0, "bade*": 0.0}, -2.0, -0.5, 0.3, 0.8)
    runs = "x bad y z bad bad q".split()
    marked = crf.emissions(runs)
    got = crf.marginals(marked, len(runs))
    e = {k: w for k, w in marked}
    total, one = 0.0, Counter()
    for code in range(1 << len(runs)):
        states = [code >> k & 1 for k in range(len(runs))]
        weight = sum((crf.bias + e.get(k, 0.0)) * s + {(0, 0): 0, (0, 1): crf.enter, (1, 0): crf.leave, (1, 1): crf.stay}[(states[k - 1] if k else 0), s] for k, s in enumerate(states))
        total += np.exp(weight)
        for k in e:
            one[k] += np.exp(weight) * states[k]
    assert got == pytest.approx([one[k] / total for k, _ in marked])


def test_pipeline(spark, sf_dir):
    import corpus_pipeline

    docs = common.table(spark, sf_dir, "documents")
    columns, before = docs.columns, docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf_dir)
        assert docs.columns == columns, name
        if name != "mix":
            assert 0 < docs.count() <= before
            before = docs.count()
    assert corpus_pipeline.run(spark, sf_dir).count() > 0


def test_pipeline_drops_rows_not_ids(spark):
    import corpus_pipeline

    rng = np.random.default_rng(9)
    a, b, c, d = (" ".join(f"w{x}" for x in rng.integers(0, 5000, 60)) for _ in range(4))
    near = "other " + a.split(" ", 1)[1]
    rows = [(1, a), (2, a), (2, b), (3, c), (3, c), (3, c), (4, d), (None, d), (None, "no id"), (None, "no id"), (5, near), (5, "all of its own"), (6, "."), (7, None), (8, "")]
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long").repartition(3)
    key = lambda df: sorted(((r.doc_id, r.text) for r in df.collect()), key=repr)
    exact = corpus_pipeline.drop_exact_copies(spark, docs, "")
    assert exact.columns == docs.columns
    stay = [(1, a), (2, b), (3, c), (4, d), (None, "no id"), (5, near), (5, "all of its own"), (6, "."), (7, None)]
    assert key(exact) == sorted(stay, key=repr)
    assert key(corpus_pipeline.drop_near_copies(spark, exact, "")) == sorted((x for x in stay if x != (5, near)), key=repr)
    # Near deduplication alone: repeats of a kept row, and of a text without words, become one; rows without doc_id stay.
    direct = [(1, a), (2, b), (3, c), (4, d), (None, d), (None, "no id"), (None, "no id"), (5, "all of its own"), (6, "."), (7, None), (8, "")]
    assert key(corpus_pipeline.drop_near_copies(spark, docs, "")) == sorted(direct, key=repr)
    twice = spark.createDataFrame([(1, a), (1, near), (1, b), (1, " "), (1, " ")], "doc_id long, text string")
    assert Counter(t for _, t in key(corpus_pipeline.drop_near_copies(spark, twice, ""))) == Counter([min(a, near), b, " "])


def test_near_dedup_of_a_doc_id_with_two_texts(spark):
    rng = np.random.default_rng(10)
    a, b, c = (" ".join(f"w{x}" for x in rng.integers(0, 5000, 60)) for _ in range(3))
    rows = [(4, a), (4, b), (4, c)] + [(10 + k, f"x{k} " + t.split(" ", 1)[1]) for k, t in enumerate((a, b, c))] + [(2, b)]
    found = {r.doc_id: r.component_id for r in near_dedup.groups(spark.createDataFrame(rows, "doc_id long, text string")).collect() if r.doc_id != 4}
    assert found == {10: 4, 11: 2, 12: 4, 2: 2}


CLASHES = ["content", "digest", "keep_id", "of_name", "own_key", "of_key", "of_group", "own_bucket", "own_size", "SIZE", "slot", "quality_score", "own_text", "own_lang", "mix_rate", "of_target", "component_id", "row_key", "kept", "__score", "range", "host", "path"]


def test_clashing_names_stay(spark, tmp_path):
    import corpus_pipeline

    rng = np.random.default_rng(12)
    text = lambda: " ".join(f"w{x}" for x in rng.integers(0, 900, 40))
    first = text()
    rows = [(k, first if k % 5 == 0 else text(), "en", f"s{k % 2}", 7, *(f"{c}{k}" for c in CLASHES)) for k in range(20)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"`{c}` string" for c in CLASHES)).repartition(2)
    spark.createDataFrame([(1, 1, 0), (2, 0, 1), (3, 1, 0), (4, 0, 0)], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    given = {r.doc_id: tuple(r) for r in df.collect()}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        done = stage(spark, df, str(tmp_path))
        found = done.collect()
        assert done.columns == df.columns and found, name
        assert all(tuple(r) == given[r.doc_id] for r in found), name
    assert {r.doc_id for r in exact_dedup.survivors(df).collect()} == set(given) - {5, 10, 15}
    dealt = sharding.shuffled(df, 4)
    assert all(tuple(r)[: len(df.columns)] == given[r.doc_id] for r in dealt.collect()) and dealt.columns[-3:] == ["_size", "shard", "_slot"]
    pages = df.select(F.col("doc_id").alias("page_id"), F.lit("http://a.example/x").alias("url"), F.col("text").alias("html"), "host", "path")
    assert html_extract.extract(pages).count() == 20
    for make in (token_counts.count_tokens, bpe_codec.encode_digests, merkle.compare_with_next, near_dedup.groups, mixing.copies_of, lambda d: toxicity.tag(d, None)):
        assert make(df).count() == 20


def test_pipeline_on_awkward_tables(spark, docs, empty, tmp_path):
    import corpus_pipeline

    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    for df in (docs, empty):
        for name, stage in corpus_pipeline.STAGES[:-1]:
            df = stage(spark, df, str(tmp_path))
            assert df.columns == docs.columns, name
        assert corpus_pipeline.encode(spark, df, "").columns == ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
        corpus_pipeline.encode(spark, df, "").collect()


def test_one_very_long_word_and_text(spark, library):
    rng = np.random.default_rng(13)
    word = "".join(map(chr, rng.integers(97, 123, 1_000_000)))
    text = "Some words, and more; 12 of them.\n" * 150_000 + "idiot 你好 " * 1000
    frame = spark.createDataFrame([(1, word), (2, text), (3, "short")], "doc_id long, text string").coalesce(1)
    ids = {i: library.encode(t, add_special_tokens=False).ids for i, t in ((1, word), (2, text))}
    found = {r.doc_id: r for r in bpe_codec.encode_digests(frame).collect()}
    counted = {r.doc_id: r.n_tokens for r in token_counts.count_tokens(frame).collect()}
    for i, x in ids.items():
        assert found[i].n_tokens == counted[i] == len(x) and found[i].ids_sha256 == hashlib.sha256(struct.pack(f"<{len(x)}I", *x)).hexdigest()
        assert found[i].decoded_sha256 == hashlib.sha256(library.decode(x, skip_special_tokens=False).encode()).hexdigest()
    crf = toxicity.Crf({"idiot": 9.0}, -4.0, -1.0, 0.0, 0.0)
    tagged = {r.doc_id: r for r in toxicity.tag(frame, crf).collect()}
    assert len(tagged[2].spans) == 1000 and text[tagged[2].spans[0].start :].startswith("idiot") and tagged[1].spans == []
    assert len(near_dedup.groups(frame).collect()) == len(merkle.compare_with_next(frame).collect()) == 3


def test_long_texts_part_by_part(monkeypatch):
    text = ("Ein Wort,  zwei\tWörter 你好 x\n" * 400).encode()
    whole = common.shingle_hashes(text, 3), quality.content_view(text), str(merkle.Tree.of(text.decode()))
    monkeypatch.setattr(common, "PART", 100)
    assert (common.shingle_hashes(text, 3) == whole[0]).all() and np.allclose(quality.content_view(text), whole[1], atol=1e-5) and str(merkle.Tree.of(text.decode())) == whole[2]
    assert "".join(common.parts(text.decode())) == text.decode() and max(map(len, common.parts(text.decode()))) < 120
    assert [*common.parts("")] == [] and [*common.parts("a" * 500)] == ["a" * 500]


def test_exact_mode_and_default_agree(spark):
    documents = common.table(spark, "/root/testdata/sf0.01", "documents")
    default, exact = ({r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.groups(documents, 3, 85, exact=x).collect()} for x in (False, True))
    assert default == exact and len({c for _, c in exact.values()}) < len(exact)


def test_rows_without_doc_id_in_ranges(spark):
    rows = [(None, f"text number {k} of many") for k in range(40)] + [(k, f"named {k}") for k in range(10)]
    frame = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    sent, n = merkle.with_next(frame, rows_each=5)
    assert n > 8 and sent.where("not ahead").count() == 50 and sent.where("ahead").count() == n
    per = sent.where("doc_id is null and not ahead").groupBy("range").count().collect()
    assert len(per) == 8 and merkle.compare_with_next(frame).count() == 50


def test_short_and_unspaced_texts_share_pieces():
    words = [f"word{k}" for k in range(12)]
    one, other = (merkle.Tree.of(" ".join(x)) for x in (words, [*words[:6], *(f"new{k}" for k in range(6))]))
    assert merkle.likeness(one, other) == pytest.approx(6 / 18)
    rng = np.random.default_rng(14)
    han = "".join(map(chr, rng.integers(0x4E00, 0x9FA5, 900)))
    assert 0.2 < merkle.likeness(merkle.Tree.of(han), merkle.Tree.of(han[:450] + han[:450][::-1])) < 0.5


BODY = "<p>" + "long text of the article " * 30 + "</p>"
LONG_BLOCK = " ".join(["long text of the article"] * 30)


@pytest.mark.parametrize(
    ("source", "blocks"),
    [
        (f'<nav>m</nav><article><h1>Title</h1><p>Intro</p><div class="body">{BODY}</div></article><footer>f</footer>', ["Title", "Intro", LONG_BLOCK]),
        (f"<article><h1>Title</h1><section>{BODY}</section><section>{BODY}</section></article>", ["Title", LONG_BLOCK, LONG_BLOCK]),
        (f'<article><div class="article-header"><h1>T</h1></div><h2 id="social-impact">Soc</h2><p class="notice-period">np</p><h2 id="related-work">RW</h2>{BODY}</article>', ["T", "Soc", "np", "RW", LONG_BLOCK]),
        (f"<article>{BODY}<p>eq <math><mi>x</mi></math> in <svg><title>zz</title></svg><noscript>ns</noscript> end <script>x</script>fin</p></article>", [LONG_BLOCK, "eq x in ns end fin"]),
        (f'<article>{BODY}<div class="comments"><article>{BODY}</article></div><div class="ad">x</div><div id="Cookie-Notice">c</div><ul class="share-buttons"><li>x</ul></article>', [LONG_BLOCK]),
        (f'<div class=wrap><div class="site-header"><h1>Site</h1></div><div class="post"><header><h1>T</h1></header><p>lead</p><div class=text>{BODY}</div><footer>by</footer></div><div class="comment-list">{BODY}{BODY}</div><div class=other>else</div></div>', ["T", "lead", LONG_BLOCK]),
        (f"<div class=a><div class=hero><h1>T</h1></div><div class=b>{BODY}</div></div>", ["T", LONG_BLOCK]),
        (f"<main><h1>T</h1><article>{BODY}</article></main>", ["T", LONG_BLOCK]),
        (f"<article><ul><li>a<li>b</ul><table><tr><td>1<td>2</table><blockquote>q</blockquote><pre>c  d</pre>{BODY}</article>", ["a", "b", "1", "2", "q", "c d", LONG_BLOCK]),
        (f"<div><form><input>never closed<p>gone</div><div>{BODY}</div>", [LONG_BLOCK]),
    ],
)
def test_whole_articles(source, blocks):
    page = html_extract.Page(f"<!DOCTYPE html><html><head><title>x</title></head><body>{source}</body></html>")
    assert page.text(page.best()[0]).split("\n") == blocks


def test_hot_host_and_missing_path(spark):
    rows = [(k, "https://hot.example/p", f"<body><div class=top>top</div><div class='text t{k}'><h1>T{k}</h1>{BODY}</div></body>") for k in range(300)]
    rows += [(1000, "https://hot.example/q", f"<body><main><h1>Other</h1>{BODY}</main></body>"), (1001, "https://hot.example/r", f"<body><div class='text t0'>tiny</div><div id=z><h1>Else</h1>{BODY * 4}</div></body>")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(4)
    done = html_extract.extract(df)
    plan = done._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan and "hashpartitioning" not in plan
    found = {r.page_id: r.text.split("\n")[0] for r in done.collect()}
    assert all(found[k] == f"T{k}" for k in range(300)) and found[1000] == "Other" and found[1001] == "Else"


def plain_co_training(views, labels, pool, rounds):
    """Co-training again, the long way: scipy-free descent on the same loss, all rows in memory."""
    every = [np.concatenate([v, p]) for v, p in zip(views, pool, strict=True)]
    models = [quality.fit(v, labels, e.mean(0), e.std(0) + 1e-3) for v, e in zip(views, every, strict=True)]
    for _ in range(rounds):
        sure = []
        for m, p in zip(models, pool, strict=True):
            chance = quality.sigmoid(m.margin(p))
            sure.append((np.maximum(chance, 1 - chance) >= quality.SURE, (chance > 0.5).astype(float)))
        new = []
        for k, m in enumerate(models):
            taken, taught = sure[1 - k]
            x, y = (views[k] - m.mean) / m.scale, labels
            z, t = (pool[k][taken] - m.mean) / m.scale, taught[taken]
            weight = lambda y: np.where(y > 0, 0.5 / max(1, (y > 0).sum()), 0.5 / max(1, (y == 0).sum()))
            share = 0.5 if len(t) else 1.0
            w, bias = m.weights.copy(), m.bias
            for _ in range(4000):
                gap, other = share * weight(y) * (quality.sigmoid(x @ w + bias) - y), 0.5 * weight(t) * (quality.sigmoid(z @ w + bias) - t)
                w, bias = w - 0.02 * (x.T @ gap + z.T @ other + quality.RIDGE * w), bias - 0.02 * (gap.sum() + other.sum())
            new.append(quality.Linear(m.mean, m.scale, w, bias))
        models = new
    return models


def test_co_training_against_a_plain_version(spark):
    rng = np.random.default_rng(15)
    truth = rng.integers(0, 2, 240)
    raw = [(truth[:, None] * 2 - 1) * 1.2 + rng.normal(size=(240, n)) for n in (4, 3)]
    wide = [np.zeros((240, n), np.float16) for n in quality.WIDTH.values()]
    for w, r in zip(wide, raw, strict=True):
        w[:, : r.shape[1]] = r
    views, labels = [w[:40].astype(np.float32) for w in wide], truth[:40].astype(float)
    pool = spark.createDataFrame([tuple(bytearray(w[k].tobytes()) for w in wide) for k in range(40, 240)], "content binary, metadata binary")
    own = quality.co_train(views, labels, pool, 1)
    fold = np.arange(40) % 5 == 4
    other = plain_co_training([v[~fold] for v in views], labels[~fold], [w[40:].astype(np.float32) for w in wide], 1)
    for a, b, w in zip(own.views, other, wide, strict=True):
        x, y = a.margin(w.astype(np.float32)), b.margin(w.astype(np.float32))
        assert np.corrcoef(x, y)[0, 1] > 0.98 and ((x > 0) == (y > 0)).mean() > 0.97
    right = (own.score([w.astype(np.float32) for w in wide]) >= 0.5) == truth
    assert right.mean() > 0.97
