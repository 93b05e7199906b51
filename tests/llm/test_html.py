"""Site templates: counts against a plain recount, texts that must stay, and linear time."""

import re
import time
from collections import defaultdict

import pytest

from itemset_engine.llm import html_templates as ht


def extracted(spark, pages, limit=500_000):
    df = spark.createDataFrame([(k, u, h) for k, (u, h) in enumerate(pages)], "page_id long, url string, html string")
    return [r.text for r in ht.extract(df, broadcast_rows=limit).orderBy("page_id").collect()]


def recounted(pages, least=5, share=0.02, running=0.25, many=100):
    """Texts by counting in plain Python, from the parsed subtrees of each page on."""
    place = []
    for url, _ in pages:
        host = re.match(r"https?://([^/?#:]+)", url)[1].lower()
        step = re.match(r"https?://[^/?#]*/+([^/?#]+)/", url)
        place.append((host, (host, step[1]) if step else host))
    seen = defaultdict(lambda: defaultdict(dict))  # host -> (hash, kind) -> digest -> sections
    for (host, section), (_, page) in zip(place, pages, strict=True):
        for key, digest in ht.subtrees(page).items():
            seen[host][key].setdefault(digest, set()).add(section)
    out = []
    for (host, section), (_, page) in zip(place, pages, strict=True):
        n_host = len(seen[host][0, ht.PLAIN])
        in_section = lambda key: sum(section in s for s in seen[host][key].values())  # noqa: E731, B023
        n_section = in_section((0, ht.PLAIN))
        template, wide, hinted = set(), set(), {0} if n_host >= least else set()
        for key, by in seen[host].items():
            h, kind = key
            n, m = len(by), in_section(key)
            if kind == ht.SLOT:
                hinted |= {h} if n >= least else set()
            elif h:
                template |= {h} if n >= least and n >= share * n_host or n >= many or section != host and m >= least and m >= share * n_section else set()
                wide |= {h} if n >= least and n >= running * n_host or section != host and m >= least and m >= running * n_section else set()
                hinted |= {h} if kind == ht.HINTED and n >= 2 else set()
        out.append(ht.main_text(page, template, wide, hinted))
    return out


def site():
    """Pages of hosts without tell-tale tags, classes or ids."""
    menu = "<div class='q1'><a href='/a'>Start</a> <a href='/b'>About us</a></div>"
    pages = [("http://plain.org/x/%d" % k, f"<body>{menu}<div class='z'><p>Text {k} of the page.</p></div><div class='q2'>All rights kept</div></body>") for k in range(30)]
    # a section with a box of its own, and a shared passage on a few pages
    pages += [("http://plain.org/news/%d" % k, f"<body>{menu}<div class='q9'>News desk</div><div class='z'><p>Item {k}.</p>{'<p>A shared passage.</p>' if k < 3 else ''}</div></body>") for k in range(6)]
    pages += [("http://small.org/", f"<body>{menu}<div class='sidebar'>Side</div><p>Only page</p></body>")]
    pages += [("http://med.org/%d" % k, f"<body><main><h1>Drug {k}</h1><section id='side-effects'><p>Effect {k}</p></section><section class='comments'><div>Reader {k} says</div></section></main></body>") for k in range(8)]
    return pages


def test_counts_decide(spark):
    pages = site()
    want = recounted(pages)
    assert [ht.main_text(h) for _, h in pages] != want  # the counts change texts
    assert want[0] == "Text 0 of the page." and want[30] == "Item 0. A shared passage." and want[36] == "Start About us Only page"
    assert want[37] == "Drug 0 Effect 0"
    for limit in (500_000, 0):
        assert extracted(spark, pages, limit) == want


@pytest.mark.parametrize(("page", "text"), [
    ("<main><h1>Headline</h1><p>Lead.</p><article><p>x</p></article></main>", "Headline Lead. x"),
    ("<article><p>one</p></article><div>between</div><article><p>two</p></article>", "one two"),
    ("<article><p>Let <math><mi>x</mi><mo>=</mo><mn>1</mn></math> hold</p></article>", "Let x=1 hold"),
    ("<div class='social-history'>kept</div><div id='comments-on-law'>kept too</div>", "kept kept too"),
    ("<article><header><h1>Title</h1></header><p>b</p><footer>f</footer></article>", "Title b"),
    ("<p title='a > b'>x &lt; y</p> 1 < 2 <p", "x < y 1 < 2"),
    ("<p>&#0000000065; &#99999999999; &#x41;</p>", "A � A"),
    ("<svg><title>t</title></svg><p>a<script>var x='</p>'</script>b", "ab"),
])
def test_text_that_stays(page, text):
    assert ht.main_text(page) == text


@pytest.mark.parametrize("part", ["<p ", "<p a=\"", "<p a='\"", "<!--", "</p>", "<a href=\"x>", "class=", "<", "<b", "&#1", "<div></p>", "<p><button><i>", "<script>", "<?"])
def test_linear(part):
    page = part * (1_000_000 // len(part))
    took = []
    for n in (len(page) // 4, len(page)):
        start = time.process_time()
        ht.main_text(page[:n])
        took.append(time.process_time() - start)
    assert took[1] < max(1.0, 8 * took[0])


def test_deep_nesting_keeps_text():
    assert ht.main_text("<div>" * 5000 + "deep" + "</div>" * 5000 + "<p>end</p>") == "deep end"
    assert ht.subtrees("<div>" * 5000 + "deep")


def test_counts_are_written_in_few_files(spark, monkeypatch):
    """Each file costs its executor a process; with many shuffle partitions there were as many files."""
    files, write = {}, ht.stored

    def noted(df, name):
        out = write(df, name)
        files[name] = len(out.inputFiles())
        return out

    monkeypatch.setattr(ht, "stored", noted)
    pages = spark.createDataFrame([(k, f"https://a.b/{k % 7}/", f"<nav>menu</nav><p>text of page {k}</p>" * 3) for k in range(300)], "page_id long, url string, html string")
    old = {c: spark.conf.get(c) for c in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")}
    try:
        spark.conf.set("spark.sql.shuffle.partitions", "97")
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
        assert ht.extract(pages).where("text like 'text of page%'").count() == 300
    finally:
        for c, v in old.items():
            spark.conf.set(c, v)
    assert set(files) == {"subtree-counts", "templates"} and max(files.values()) <= 4 * spark.sparkContext.defaultParallelism
