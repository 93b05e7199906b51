"""Corpus operators against brute force, on the smallest tables plus awkward rows."""

import hashlib
import itertools
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from itemset_engine.llm import decontaminate, html_templates, ngram_jaccard, pii, quality_fm, quotation, repetition, sentencepiece_sa, sharding, token_output
from itemset_engine.llm.components import connected_components

_tokenizer_assets = pytest.importorskip("itemset_engine._tokenizer_assets")
WORDS = _tokenizer_assets.path("word_bpe_49k.json")
PIECES = _tokenizer_assets.path("piece_bpe_32k.model")
ODD = [None, "", " \n\t ", "one", "one two three", "ONE two\x0bthree", "a b c d", "x" * 5000, "w " * 30000, "é ß　İ ﬁ 中文", "tab\tand\rreturn", "<|endoftext|> it's", "a\x00b", "a\x1cb", "  two  spaces "]


@pytest.fixture(scope="module")
def docs(spark, sf):
    base = spark.read.parquet(f"{sf}/documents.parquet").limit(140)
    rows = [(10_000 + k, t, "en", "s", 0, "x", 7) for k, t in enumerate(ODD)] + [(10_000, None, "en", "s", 0, "x", 7), (10_003, "one", "en", "s", 0, "x", 7), (None, "no id at all here", "en", "s", 0, "x", 7)]
    odd = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, shard string, slot long")
    copies = base.limit(30).select((F.col("doc_id") + 20_000).alias("doc_id"), F.concat("text", F.lit(" tail")).alias("text"), "lang", "source", "n_chars")
    long_ = base.orderBy(F.length("text").desc()).limit(1).select(F.lit(31_000).cast("long").alias("doc_id"), F.repeat("text", 6).alias("text"), "lang", "source", "n_chars")
    every = base.unionByName(copies).unionByName(long_).withColumns({"shard": F.lit("x"), "slot": F.lit(7).cast("long")})
    out = every.unionByName(odd)
    path = f"/tmp/checkpoints/corpus-tests/{random.randrange(1 << 60)}"
    out.repartition(3).write.parquet(path)
    return spark.read.parquet(path)


@pytest.fixture(scope="module")
def rows(docs):
    return [(r.doc_id, r.text) for r in docs.collect()]


def none(docs):
    return docs.where("false")


def low(t):
    return (t or "").translate({c: c + 32 for c in range(65, 91)})


def spaced(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def shingles(t, n):
    w = spaced(low(t))
    return frozenset([tuple(w)] if 0 < len(w) < n else [tuple(w[k : k + n]) for k in range(len(w) - n + 1)])


def brute_components(rows, n, percent):
    sets = [shingles(t, n) for _, t in rows]
    root = list(range(len(rows)))

    def find(k):
        while root[k] != k:
            root[k] = root[root[k]]
            k = root[k]
        return k

    for a, b in itertools.combinations(range(len(rows)), 2):
        if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
            root[find(a)] = find(b)
    least = {}
    for k, (i, _) in enumerate(rows):
        if i is not None:
            least[find(k)] = min(least.get(find(k), i), i)
    return sorted(((i, len(sets[k]), least.get(find(k)) if sets[k] else i) for k, (i, _) in enumerate(rows)), key=str)


@pytest.mark.parametrize(("width", "percent", "wide"), [(4, 85, 64), (5, 80, 2), (2, 60, 3)])
def test_jaccard_components(docs, rows, width, percent, wide):
    got = ngram_jaccard.ngram_jaccard_components(docs, width, percent, wide, 1 << 12).collect()
    assert sorted(((r.doc_id, r.n_shingles, r.component_id) for r in got), key=str) == brute_components(rows, width, percent)


def test_jaccard_large_family(spark):
    r = random.Random(5)
    base = [f"w{r.randrange(10**6)}" for _ in range(120)]
    texts = []
    for k in range(90):
        w = list(base)
        for _ in range(k % 4):
            w[r.randrange(120)] = f"v{r.randrange(10**6)}"
        texts.append((k, " ".join(w)))
    texts += [(200 + k, " ".join(base[:60] + [f"u{k}_{j}" for j in range(60)])) for k in range(20)]
    df = spark.createDataFrame(texts, "doc_id long, text string").repartition(3)
    got = ngram_jaccard.ngram_jaccard_components(df, wide=8).collect()
    assert sorted(((x.doc_id, x.n_shingles, x.component_id) for x in got), key=str) == brute_components(texts, 4, 85)


def test_jaccard_link_counts(spark):
    r = random.Random(7)
    texts = []
    for f in range(3):
        base = [f"w{r.randrange(10**6)}" for _ in range(120)]
        for k in range((90, 70, 5)[f]):  # two families in wide lists, one in none
            w = list(base)
            for _ in range(k % 4):
                w[r.randrange(120)] = f"v{r.randrange(10**6)}"
            texts.append(" ".join(w))
    texts += ["", "one two three four five", "no near copy of anything at all"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    sets = [shingles(t, 4) for t in texts]
    want = [sum(k != j and 100 * len(s & q) >= 85 * len(s | q) > 0 for j, q in enumerate(sets)) for k, s in enumerate(sets)]
    assert len(set(want)) > 10
    for wide, block in ((8, 16), (64, 256), (500, 256)):
        got = ngram_jaccard.ngram_jaccard_components(df, wide=wide, count_links=True, block=block).orderBy("doc_id").collect()
        assert [x.n_links for x in got] == want
    assert ngram_jaccard.run_links_query(spark, none(df)).collect() == []


def test_jaccard_edges(docs, spark):
    assert ngram_jaccard.ngram_jaccard_components(none(docs)).collect() == []
    kept = ngram_jaccard.deduplicated(docs, width=5, percent=80)
    assert kept.columns == docs.columns
    found = ngram_jaccard.ngram_jaccard_components(docs, 5, 80)
    want = {r.component_id for r in found.where("doc_id = component_id").collect()}
    ids = [r.doc_id for r in kept.where("doc_id is not null").collect()]
    assert sorted(ids) == sorted(want)
    text = docs.where("doc_id = 10006").first().text
    more = spark.createDataFrame([(None, "free text without an id of any kind"), (None, "free text without an id of any kind"), (None, ""), (None, text)], "doc_id long, text string")
    mixed = docs.where("doc_id = 10006").select("doc_id", "text").unionByName(more)
    assert sorted((str(r.doc_id), r.text) for r in ngram_jaccard.deduplicated(mixed).collect()) == [("10006", text), ("None", ""), ("None", more.first().text)]


sets_ = st.lists(st.sets(st.integers(0, 30), max_size=15), max_size=12)


@settings(max_examples=150, deadline=None)
@given(sets_, st.sets(st.integers(0, 30), max_size=15), st.integers(1, 12))
def test_divide_skip(sets, query, least):
    as_array = lambda s: np.array(sorted(s), np.uint64)
    got = ngram_jaccard.DivideSkip([as_array(s) for s in sets]).search(as_array(query), least)
    assert got == {k: len(s & query) for k, s in enumerate(sets) if len(s & query) >= least}
    for s in sets:
        assert ngram_jaccard.most_common(len(s), ngram_jaccard.sketch(as_array(s)), len(query), ngram_jaccard.sketch(as_array(query))) >= len(s & query) or not s or not query


def test_components(spark):
    r = random.Random(2)
    links = [(r.randrange(300), r.randrange(300)) for _ in range(180)] + [(k, k + 1) for k in range(400, 440)] + [(500, k) for k in range(501, 540)]
    got = {x.node: x.label for x in connected_components(spark.createDataFrame(links, "a long, b long")).collect()}
    root = {}

    def find(k):
        root.setdefault(k, k)
        while root[k] != k:
            k = root[k]
        return k

    for a, b in links:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    assert got == {k: find(k) for a, b in links if a != b for k in (a, b)}
    assert connected_components(spark.createDataFrame([], "a long, b long")).collect() == []


def test_token_output(docs, rows, spark):
    assert token_output.checked(WORDS, [t or "" for _, t in rows])
    got = token_output.run_query(spark, docs).orderBy("start").collect()
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(WORDS)
    want = Counter()
    for i, t in rows:
        ids = [*tok.encode(t or "", add_special_tokens=False).ids, 1]
        want[(i, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))] += 1
    assert Counter((r.doc_id, r.n_tokens, r.ids_crc32) for r in got) == want
    at = 0
    for r in got:
        assert r.start == at
        at += r.n_tokens
    ids = [r.doc_id for r in got if r.doc_id is not None]
    assert ids == sorted(ids)
    assert token_output.run_query(spark, none(docs)).collect() == []


def test_segment_access(docs, tmp_path):
    dictionary = token_output.train_dictionary(docs, WORDS, 1, sample_docs=20)
    table = token_output.write_segments(docs, WORDS, str(tmp_path / "seg"), dictionary, partitions=3)
    row = table.first()
    seg = token_output.Segment(bytes(row.blob), dictionary)
    assert len(seg.ids(0)) == seg.starts[1] and seg.ids(0)[-1] == 1
    with pytest.raises(ValueError):
        token_output.Segment(bytes(row.blob), dictionary + b"x")
    assert token_output.export_segments(table, str(tmp_path / "out")).count() == table.count() == len(list((tmp_path / "out").glob("*.bin")))


ITEM = "the quick brown fox jumps over the lazy dog and then some more words follow"


def test_decontamination(spark):
    items = [(1, ITEM), (2, "short item"), (2, "short item"), (10, "SHORT Item"), (3, None), (None, ITEM), (4, "..."), (5, ITEM.replace("quick", "slow"))]
    bench = spark.createDataFrame(items, "item_id long, text string")
    texts = ["nothing here", f"x {ITEM} y", ITEM.upper(), ITEM[:40], "a short, item! short item", None, "", "short", ITEM + " " + ITEM, "über short item é", "w " * 5000 + ITEM]
    texts += [" ".join(ITEM.split()[k : k + 10]) for k in range(5)] + [" ".join(ITEM.split()[k : k + 9]) for k in range(5)]
    docs = spark.createDataFrame([(k, t, "c") for k, t in enumerate(texts)], "doc_id long, text string, n_items string")
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low(t))
    for limit in (64 << 20, 40):
        got = {r.doc_id: r for r in decontaminate.contamination(docs, bench, table_bytes=limit).collect()}
        for k, t in enumerate(texts):
            w, hit, found = words(t), set(), set()
            for i, x in items:
                v = words(x)
                m = min(10, len(v))
                for a in range(len(v) - m + 1 if m and i is not None else 0):
                    for b in range(len(w) - m + 1):
                        if v[a : a + m] == w[b : b + m]:
                            hit |= set(range(b, b + m))
                            found.add(str(i))
            r = got[k]
            assert (r.n_words, r.n_hit, r.n_items, r.contaminated) == (len(w), len(hit), len(found), bool(hit)), t
            assert r.items_sha256 == hashlib.sha256(",".join(sorted(found)).encode()).hexdigest()
    kept = decontaminate.decontaminated(docs, bench)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == {k for k, r in got.items() if not r.contaminated}
    assert decontaminate.contamination(docs.where("false"), bench).collect() == []
    assert not decontaminate.contamination(docs, bench.where("false")).where("contaminated").count()


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(1, 30), min_size=1, max_size=9), st.integers(1, 5))
def test_minimax(sizes, shards):
    best = min(max(sum(sizes[a:b]) for a, b in zip((0, *cut), (*cut, len(sizes)))) for cut in itertools.combinations_with_replacement(range(len(sizes) + 1), shards - 1))
    capacity, cuts = sharding.minimax_cuts(np.array(sizes), shards)
    assert capacity == best and max(sum(sizes[a:b]) for a, b in zip((0, *cuts), (*cuts, len(sizes)))) <= best and len(cuts) == shards - 1


def test_sharding(docs, rows, spark):
    got = sharding.run_query(spark, docs).collect()
    assert Counter((r.doc_id, r["size"], r.text_crc32) for r in got) == Counter((i, len((t or "").encode()) + 8, zlib.crc32((t or "").encode())) for i, t in rows)
    slots = {}
    for r in got:
        slots.setdefault(r.shard, []).append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values()) and max(slots) < 24
    text = dict(rows)
    where = {}
    for r in got:
        if text[r.doc_id] is not None:
            where.setdefault(text[r.doc_id], set()).add(r.shard)
    assert all(len(s) == 1 for s in where.values())
    assert sharding.run_query(spark, none(docs)).collect() == []


def test_quality(spark):
    r = random.Random(1)
    good = lambda: " ".join(r.choice(["the", "of", "river", "stone", "light", "and"]) + r.choice(["", "s", "."]) for _ in range(60))
    bad = lambda: " | ".join(r.choice(["buy", "now", "$$$", "click"]) for _ in range(60))
    texts = [(k, good() if k % 3 else bad(), "c") for k in range(300)] + [(900, None, "c"), (901, "", "c"), (None, good(), "c")]
    docs = spark.createDataFrame(texts, "doc_id long, text string, score string")
    labels = spark.createDataFrame([(k, int(k % 3 > 0), 0) for k in range(300)] + [(5, None, 0), (None, 1, 0), (7, 1, 0)], "doc_id long, quality int, toxic int")
    got = {x.doc_id: x for x in quality_fm.run_query(spark, docs, labels).collect()}
    assert len(got) == len(texts) and all(0 <= x.score <= 1 and x.predicted == int(x.score >= 0.3) for x in got.values())
    held = [x for k, x in got.items() if k is not None and zlib.crc32(str(k).encode()) % 5 == 0]
    assert all(x.held_out for x in held) and sum(x.held_out for x in got.values()) == len(held)
    right = [x.predicted == int(x.doc_id % 3 > 0) for x in held if x.doc_id < 300]
    assert sum(right) >= 0.95 * len(right)
    flipped = labels.withColumn("quality", F.when(quality_fm.held_out(), 1 - F.col("quality")).otherwise(F.col("quality")))
    again = {x.doc_id: x.score for x in quality_fm.run_query(spark, docs, flipped).collect()}
    assert all(abs(again[k] - x.score) < 1e-9 for k, x in got.items())
    assert quality_fm.run_query(spark, none(docs), labels).collect() == []
    assert quality_fm.run_query(spark, docs, none(labels)).count() == len(texts)


def test_factor_machine_identity():
    rng = np.random.default_rng(0)
    n = quality_fm.N_FEATURES
    fm = quality_fm.FactorMachine(0.3, rng.normal(size=n).astype(np.float32), rng.normal(size=(n, 4)).astype(np.float32), np.zeros(17, np.float32), np.ones(17, np.float32))
    i, x = np.array([3, 8, 20, 40]), np.array([0.5, -1, 2, 0.25], np.float32)
    want = fm.bias + (fm.w[i] * x).sum() + sum((fm.v[i[a]] * fm.v[i[b]]).sum() * x[a] * x[b] for a, b in itertools.combinations(range(4), 2))
    assert abs(float(fm.logits(i, x, np.array([0, 4]))[0][0]) - float(want)) < 1e-3


def test_quotation(spark):
    rows = [
        (1, 0, "u", "Hello there\nhow are you?", 1), (1, 1, "a", "fine thanks\nand you", 1), (1, 2, "u", "On Monday X wrote:\n> hello   THERE!\n\nso?", 1),
        (1, 3, "a", ">> Hello there\n> so?\nyes", 1), (1, 3, "a", ">> Hello there\n> so?\nyes", 1), (2, 5, "u", None, 1), (None, 1, "u", "x", 1), (3, None, "u", "y", 1),
        (4, 0, "u", "", 1), (4, 1, "a", "> never said\nb", 1), (5, 0, "u", "a\na", 1), (5, 7, "a", "> a\nc", 1),
    ]
    rows += [(6, k, "u", f"m{k}", 1) for k in range(40)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, depth int")
    got = quotation.run_query(spark, df).collect()
    assert len(got) == len(rows)
    of = {(r.conv_id, r.turn): r for r in got}
    assert [(of[1, t].reply_to, of[1, t].link, of[1, t].depth) for t in range(4)] == [(None, "root", 0), (0, "turn", 1), (0, "quote", 1), (2, "quote", 2)]
    assert of[1, 2].own_text.strip() == "so?" and of[1, 3].own_text == "yes" and of[1, 3].n_quoted == 2
    assert of[2, 5].own_text == "" and of[None, 1].link == "root" and of[4, 1].link == "turn" and of[5, 7].reply_to == 0
    assert [of[6, k].depth for k in range(40)] == list(range(40)) and of[6, 39].root_turn == 0
    import duckdb

    from itemset_engine.llm.queries import oracle_sql

    con = duckdb.connect()
    con.register("conversations", pa.Table.from_pylist([dict(zip(("conv_id", "turn", "role", "text"), r[:4], strict=True)) for r in rows]))
    cur = con.execute(oracle_sql()["op6_quotation_linking"])
    names = [c[0] for c in cur.description]
    assert sorted(tuple(map(str, r)) for r in cur.fetchall()) == sorted(tuple(str(r[c]) for c in names) for r in got)
    assert quotation.run_query(spark, df.where("false")).collect() == []
    plan = quotation.linked_conversations(df)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


def test_quotation_of_repeated_lines(spark):
    texts = {2: "line a", 3: "line b", 4: "other", 5: "line a\nline b", 6: "more", 7: "> line a\n> line b\nyes", 8: "> line a\nagain"}
    df = spark.createDataFrame([(1, k, "u", t) for k, t in texts.items()], "conv_id long, turn long, role string, text string")
    got = {r.turn: r for r in quotation.linked_conversations(df).collect()}
    assert (got[7].reply_to, got[7].link, got[8].reply_to) == (5, "quote", 5)
    assert {r.turn: r.reply_to for r in quotation.run_query(spark, df).collect()}[7] == 5


PAGE = """<!DOCTYPE html><html><head><title>t</title><script>var a="</p>";</script><style>p{{}}</style></head><body>
<header><a href="/">Site</a></header><nav><ul><li>Home</li><li>News</li></ul></nav><div class="ad">Buy</div>
{open}<h1>Title {k}</h1><p>First <b>bold</b>&nbsp;para&amp;graph {k}<br>line<p>Second&#8212;one {k}<div class="box">Box text</div>{close}
<div class="comments"><p>I like it</p></div><aside>side</aside><form><input value="x">Search</form><div><span>Follow us</span></div><footer>&copy; x</footer></body></html>"""


def test_html(spark):
    pages = [(k, f"https://a.example.com/{k}", PAGE.format(k=k, open="<article>", close="</article>"), 1) for k in range(8)]
    pages += [(100 + k, f"http://b.example.com/{k}", PAGE.format(k=k, open="<div id='content'>", close="</div>"), 1) for k in range(8)]
    pages += [(200, None, None, 1), (201, "odd", "", 1), (202, "odd", "just text &lt;3 <p>cut &am", 1), (203, "odd", "<p>a<p>b<!-- c --><scr", 1), (0, "https://a.example.com/0", pages[0][2], 1)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string, host int")
    for limit in (500_000, 0):
        got = html_templates.extract(df, broadcast_rows=limit).collect()
        assert len(got) == len(pages)
        text = {r.page_id: r.text for r in got}
        for k in range(8):
            # the box recurs on all pages of its host: a container of the template
            assert text[k] == f"Title {k} First bold para&graph {k} line Second—one {k}"
            assert text[100 + k] == text[k]
        assert (text[200], text[201], text[202], text[203]) == ("", "", "just text <3 cut &am", "a b")
        assert all(r.n_chars == len(r.text) for r in got)
    assert html_templates.run_query(spark, df.where("false")).collect() == []


def extracted(spark, pages, limit=500_000):
    df = spark.createDataFrame([(k, u, h) for k, (u, h) in enumerate(pages)], "page_id long, url string, html string")
    return [r.text for r in html_templates.extract(df, broadcast_rows=limit).orderBy("page_id").collect()]


def test_html_running_text_recurs(spark):
    notice = "<p>Subscribe to our letter.</p><ul><li><a href='/x'>More</a></li><li>Top</li></ul><table><tr><td>Terms</td></tr></table><h3>Read on</h3>"
    quote = "<blockquote>A passage that some articles share.</blockquote>"
    pages = [("http://a.org/p", f"<nav>n</nav><article><h1>T{k}</h1><p>Body {k}</p>{quote if k < 6 else ''}<ul><li>Yes</li><li>own {k}</li></ul>{notice}</article>") for k in range(40)]
    # one article on many pages, amid different menus, is no template of its own
    pages += [("http://b.org/p", f"<div>m{k}</div><main><p>The one text</p></main>") for k in range(12)]
    for limit in (500_000, 0):
        got = extracted(spark, pages, limit)
        assert got[:40] == [f"T{k} Body {k} {'A passage that some articles share. ' if k < 6 else ''}Yes own {k}" for k in range(40)]
        assert got[40:] == ["The one text"] * 12


def test_html_whole_article(spark):
    share = "<div class='share'>Tell friends</div>"
    page = "<div class='ad'>Buy {k}</div><article><h2 id='related-work'>Related {k}</h2><section id='side-effects'>Effects {k}</section>{share}<p class='notice-period'>Period {k}</p></article><article>Second part {k}</article><div>outside</div>"
    pages = [("http://a.org/p", page.format(k=k, share=share)) for k in range(3)]
    pages += [("http://c.org/p", "<main><h1>Title</h1><article>Only article</article><p>Closing words</p><div class='comments'>So true</div></main>")]
    for limit in (500_000, 0):
        got = extracted(spark, pages, limit)
        assert got[:3] == [f"Related {k} Effects {k} Period {k} Second part {k}" for k in range(3)]
        assert got[3] == "Title Only article Closing words"


def test_html_template_on_large_host(spark):
    # 60 sections of 6 pages: a section's menu is on 1.7 % of the pages; a campaign's on 100 of 8,060
    pages = [(f"http://a.org/s{s}/{k}", f"<div class='in'><b>Section {s}</b></div><div>Body {s} {k}</div>") for s in range(60) for k in range(6)]
    pages += [(f"http://a.org/{k}", f"{'<div>Campaign</div>' if k < 100 else '<div>Few</div>' if k < 110 else ''}<div>Flat {k}</div>") for k in range(7700)]
    for limit in (500_000, 0):
        got = extracted(spark, pages, limit)
        assert got[:360] == [f"Body {s} {k}" for s in range(60) for k in range(6)]
        assert got[360:] == [f"{'Few ' if 100 <= k < 110 else ''}Flat {k}" for k in range(7700)]


def test_pieces(docs, rows, spark):
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    got = sentencepiece_sa.encoded(docs).collect()
    want = Counter()
    for i, t in rows:
        ids = model.encode(t or "")
        want[(i, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()), np.array(ids, "<u2").tobytes())] += 1
    assert Counter((r.doc_id, r.n_tokens, r.ids_crc32, bytes(r.ids)) for r in got) == want
    assert all(r.round_trip for r in got)
    assert sentencepiece_sa.run_query(spark, none(docs)).collect() == []


@settings(max_examples=60, deadline=None)
@given(st.lists(st.text(st.sampled_from("ab e\nth▁é中 "), max_size=60), max_size=8))
def test_pieces_odd_texts(texts):
    import sentencepiece

    model, codec = sentencepiece.SentencePieceProcessor(model_file=PIECES), sentencepiece_sa.PieceCodec.of(PIECES)
    ids, at = codec.encode(pa.array(texts, pa.string()))
    assert [ids[a:b].tolist() for a, b in zip(at[:-1], at[1:])] == [model.encode(t) for t in texts]


def luhn(d):
    return sum(int(c) if k % 2 == 0 else sum(map(int, str(2 * int(c)))) for k, c in enumerate(d[::-1])) % 10 == 0


def test_personal_data(docs, rows, spark):
    extra = ["mail bob@x.org, 1.2.3.4 and 999.1.1.1 card 4111 1111 1111 1111 or 4111111111111112 call +1 (555) 010-9999 +12 3", 'token = "' + "ab12" * 10 + '"', "iban DE89 3704 0044 0532 0130 00 now", "é bob@x.org", "1.2.3.4.5.6"]
    df = docs.select("doc_id", "text").unionByName(spark.createDataFrame([(50_000 + k, t) for k, t in enumerate(extra)], "doc_id long, text string"))
    texts = Counter()
    for i, t in [*rows, *((50_000 + k, t) for k, t in enumerate(extra))]:
        t = t or ""
        found = [(m.start(), 0, m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
        found += [(m.start(), 1, m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(p) <= 255 for p in m[0].split("."))]
        found += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 14 <= len(d := re.sub("[^0-9]", "", m[0])) <= 19 and luhn(d)]
        found += [(m.start(), 3, m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 10 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
        names = ("email", "ip", "card", "phone")
        text = ",".join(f"{names[k]}:{a}:{b}" for a, k, b in sorted(found))
        texts[(i, *(sum(f[1] == k for f in found) for k in range(4)), hashlib.sha256(text.encode()).hexdigest())] += 1
    got = pii.run_query(spark, df).collect()
    assert Counter((r.doc_id, r.n_email, r.n_ip, r.n_card, r.n_phone, r.base_sha256) for r in got) == texts
    spans = {r.doc_id: r.spans for r in got}
    assert "secret:9:49" in spans[50_001] and "iban:5:32" in spans[50_002]
    done = {r.doc_id: r.text for r in pii.redacted(df).collect()}
    assert "bob@x.org" not in done[50_000] and "[EMAIL]" in done[50_000] and done[10_001] == ""
    assert pii.run_query(spark, none(docs)).collect() == [] and pii.redacted(docs).columns == docs.columns


def test_trees_on_unseen_examples():
    model = pii.train(300)
    x, y = pii._examples(99, 200)
    picked = model.selects(x)
    assert y[picked].mean() > 0.95 and picked[y == 1].mean() > 0.7


def brute_repeats(w):
    best = [0] * len(w)
    for a in range(len(w)):
        for b in range(len(w)):
            if a != b:
                k = 0
                while max(a, b) + k < len(w) and w[a + k] == w[b + k]:
                    k += 1
                best[a] = max(best[a], k)
    return best


@settings(max_examples=100, deadline=None)
@given(st.lists(st.lists(st.integers(0, 3), max_size=25), max_size=5))
def test_longest_repeats(texts):
    codes = np.array([c for t in texts for c in t], np.uint64)
    first = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
    assert repetition.longest_repeats(codes, first).tolist() == [k for t in texts for k in brute_repeats(t)]


def test_quality_rules(docs, rows, spark):
    got = repetition.run_query(spark, docs).collect()
    want = Counter()
    for i, t in rows:
        w = spaced(t)
        grams = Counter(tuple(w[k : k + 3]) for k in range(len(w) - 2))
        hit = {k + j for k in range(len(w) - 2) if grams[tuple(w[k : k + 3])] > 1 for j in range(3)}
        seen, dup = set(), 0
        for line in (t or "").split("\n"):
            if spaced(line):
                dup += line in seen
                seen.add(line)
        want[(i, len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), dup, len(hit), len(w) < 50 or 100 * len(hit) > 50 * len(w))] += 1
    assert Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in got) == want
    assert not any(r.kept and r.base_failed for r in got)
    base = " ".join(f"a{k}" for k in range(80))
    rep = spark.createDataFrame([(1, base), (2, base + " x " + base), (3, base + " " + " ".join(f"a{k}" for k in range(15)))], "doc_id long, text string")
    by = {r.doc_id: r for r in repetition.run_query(spark, rep).collect()}
    assert by[1].kept and not by[2].kept and by[2].longest_repeat == 80 and by[3].longest_repeat == 15
    assert repetition.run_query(spark, none(docs)).collect() == []
    assert repetition.repetition(docs, keep=True).columns == docs.columns
