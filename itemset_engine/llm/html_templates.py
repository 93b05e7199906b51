"""HTML extraction by site template removal.

Pages are parsed into element trees; each element's subtree gets a hash of its tags, classes and
text. Spark counts, per host and per section of a host (first step of the path), on how many different
pages each hash occurs. Subtrees that recur on a share of a host's or of a section's pages are template
there and are deleted; those on many pages of a host are template whatever its size. Inside a page's explicit main container
(``article`` or ``main``) blocks of running text (paragraphs, headings, whole lists and tables, ...)
need a larger share than containers and no number is enough, since an article may share a passage with
others; there a copy of the whole article counts once, whatever surrounds it. Elements whose tag or
role says that they are no article text (menus, forms, ...) go on every page. A class or id that says so
(adverts, comments, ...) is a hint alone: such an element goes if its subtree, or its slot (tags and names from
the root down, whatever the text), recurs on the host; on a host of too few pages to count, outside of articles, by its name.
"""

from __future__ import annotations

import html as html_entities
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import few_files, stored

_QUOTE_OR_END = re.compile("[\"'>]")
_ATTR = re.compile(r"""([^\s=/"'>]+)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s>]+))?""")
_NAME = re.compile("[A-Za-z][A-Za-z0-9:-]*")
_HUGE_REFERENCE = re.compile("&#(?:[xX]([0-9A-Fa-f]{8,})|([0-9]{9,}));?")
#: Elements nested deeper than this become siblings, as browsers have it.
DEEPEST = 512
# fixed values: element names by their role in HTML
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript iframe template xmp".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark math mfrac mi mn mo mroot mrow ms msqrt msub msubsup msup mtext q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
DROPPED = frozenset("head nav header footer aside form script style noscript template iframe svg button select option textarea input dialog menu object embed applet video audio canvas map title".split())
TEXT_BLOCKS = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd blockquote pre td th figcaption caption tr table ul ol dl tbody".split())
UNITS = frozenset("p h1 h2 h3 h4 h5 h6 ul ol dl table blockquote pre figcaption".split())  # running text that goes as a whole
HEADLINES = frozenset("h1 h2 h3 h4 h5 h6".split())
ENDS_P = frozenset("address article aside blockquote details div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
CLOSES = {"li": ("li", ("ul", "ol", "menu")), "dt": ("dt dd", ("dl",)), "dd": ("dt dd", ("dl",)), "td": ("td th", ("tr", "table")), "th": ("td th", ("tr", "table")), "tr": ("tr", ("table",)), "option": ("option", ("select",))}
_NOT_TEXT_ROLE = frozenset("navigation banner contentinfo complementary search form alert dialog menu menubar toolbar alertdialog".split())
#: Whole class or id tokens (not parts of them) that hint at something else than article text; host counts decide.
_NOT_TEXT_NAME = re.compile(
    r"(?:ads?|ad[-_](?:box|slot|banner|unit|container|wrapper)|advert(?:s|isement|isements|ising)?|sponsor(?:s|ed)?|promo(?:s|tion|tions)?|banner|cookies?|(?:cookie|consent|gdpr)[-_](?:notice|banner|bar|popup|consent)|consent|notices?|gdpr|"
    r"side[-_]?bar(?:[-_]\w+)?|widgets?|widget[-_]area|(?:main|site|top|nav|page)?[-_]?menu|nav|navbar|navigation|(?:site|main|top|page)[-_](?:nav|navigation|header|footer)|breadcrumbs?|"
    r"(?:user[-_]|reader[-_])?comments?|comment[-_]?(?:list|section|area|thread|form|box)|commentlist|respond|replies|disqus(?:[-_]thread)?|share|sharing|(?:social|share|sharing)[-_](?:links|buttons|bar|share|media|icons)|social|"
    r"related|(?:related|recommended)[-_](?:posts|articles|links|stories|content)|recommend(?:ed|ations)?|newsletter(?:[-_]\w+)?|subscribe(?:[-_]\w+)?|sign[-_]?up|popup|modal|overlay|footer|header|masthead|toolbar|pagination|pager|skip[-_]?(?:link|to[-_]content)?)",
    re.I,
)


@dataclass(slots=True)
class Element:
    tag: str
    name: str = ""
    drop: bool = False
    hint: bool = False
    parts: list = field(default_factory=list)
    hash: int = 0
    slot: int = 0


def _open(tag: str, attrs: str) -> Element:
    out = Element(tag, drop=tag in DROPPED)
    for key, value in _ATTR.findall(attrs) if attrs else ():
        key, value = key.lower(), value.strip("\"'")
        if key in ("class", "id"):
            out.name += f" {value}"
            out.hint |= tag not in ("body", "html") and any(map(_NOT_TEXT_NAME.fullmatch, value.split()))
        elif key == "role":
            out.drop |= value.lower() in _NOT_TEXT_ROLE
        elif key == "hidden" or key == "aria-hidden" and value.lower() == "true" or key == "style" and re.search(r"display\s*:\s*none", value, re.I):
            out.drop = True
    return out


class _Tags:
    """Ends of tags in one text, in time linear in it: what a failed search has shown is not searched again."""

    def __init__(self, text: str):
        self.text, self.plain, self.quoted = text, -1, True

    def next_end(self, at: int) -> int:
        """The next ``>``, or -1."""
        if self.plain < at and self.plain != len(self.text):
            found = self.text.find(">", at)
            self.plain = len(self.text) if found < 0 else found
        return -1 if self.plain == len(self.text) else self.plain

    def tag_end(self, at: int) -> int:
        """The ``>`` that ends a tag, outside its quoted values; -1 if there is none. Once quotes don't close any more, the next ``>`` it is."""
        if self.next_end(at) < 0:
            return -1
        k = at
        while self.quoted:
            m = _QUOTE_OR_END.search(self.text, k)
            if m is None:
                self.quoted = False
            elif m[0] == ">":
                return m.start()
            elif self.text[k : m.start()].rstrip()[-1:] == "=":
                close = self.text.find(m[0], m.end())
                if close < 0:
                    self.quoted = False
                k = close + 1
            else:
                k = m.end()
        return self.next_end(at)


def parse(text: str) -> Element:
    """The element tree of a page, in one pass; forgiving about missing end tags and a cut end."""
    root = Element("#root")
    stack, opened, at, n, tags = [root], {}, 0, len(text), _Tags(text)

    def close(k: int) -> None:
        for one in stack[k:]:
            opened[one.tag] -= 1
        del stack[k:]

    def close_open(which: tuple[str, ...], within: tuple[str, ...]) -> None:
        if not any(opened.get(t) for t in which):
            return
        for k in range(len(stack) - 1, 0, -1):
            if stack[k].tag in which:
                return close(k)
            if stack[k].tag in within:
                return

    while at < n:
        lt = text.find("<", at)
        if lt < 0:
            stack[-1].parts.append(text[at:])
            break
        if lt > at:
            stack[-1].parts.append(text[at:lt])
        if text.startswith("<!--", lt):
            end = text.find("-->", lt + 4)
            at = n if end < 0 else end + 3
            continue
        if text[lt + 1 : lt + 2] in ("!", "?"):
            end = tags.next_end(lt)
            at = n if end < 0 else end + 1
            continue
        ending = text[lt + 1 : lt + 2] == "/"
        named = _NAME.match(text, lt + 1 + ending)
        if named is None:
            stack[-1].parts.append("<")
            at = lt + 1
            continue
        end = tags.tag_end(named.end())
        if end < 0:  # no tag ends any more: a cut tag at the very end goes, the rest is text
            last = text.rfind("<")
            stack[-1].parts.append(text[lt:last])
            if not re.match("</?[A-Za-z]", text[last : last + 3]):
                stack[-1].parts.append(text[last:])
            break
        at, tag, attrs = end + 1, named[0].lower(), text[named.end() : end]
        if ending:
            if opened.get(tag):
                close(next(k for k in range(len(stack) - 1, 0, -1) if stack[k].tag == tag))
            continue
        if tag in ENDS_P:
            close_open(("p",), ("article", "section", "div", "td", "th", "li", "blockquote", "body", "main", "button"))
        elif tag in CLOSES:
            mine, within = CLOSES[tag]
            close_open(tuple(mine.split()), within)
        one = _open(tag, attrs)
        stack[-1].parts.append(one)
        if tag in RAW:
            found = re.compile(f"</{tag}", re.I).search(text, at)
            at = n if found is None else found.start()
        elif tag not in VOID and not attrs.endswith("/") and len(stack) < DEEPEST:
            stack.append(one)
            opened[tag] = opened.get(tag, 0) + 1
    return root


def _walk(root: Element) -> list[Element]:
    """All elements, parents before children, without recursion."""
    out, todo = [], [root]
    while todo:
        one = todo.pop()
        out.append(one)
        todo += [p for p in one.parts if not isinstance(p, str)]
    return out


def hash_subtrees(root: Element) -> list[Element]:
    """Set ``hash`` (tag, names and all content) and ``slot`` (tags and names from the root down) of every element."""
    every = _walk(root)
    for one in every:
        if one.slot == 0:
            one.slot = 1
        for p in one.parts:
            if not isinstance(p, str):
                p.slot = xxhash.xxh64_intdigest(f"{one.slot:x}\x02{p.tag}\x01{p.name}") - (1 << 63)
    for one in reversed(every):
        inner = "\x00".join(" ".join(p.split()) if isinstance(p, str) else f"{p.hash:x}" for p in one.parts)
        one.hash = xxhash.xxh64_intdigest(f"{one.tag}\x01{one.name}\x01{inner}") - (1 << 63)
    return every


def main_containers(root: Element, hinted: "Hashes" = frozenset()) -> list[Element]:
    """Outermost main containers that no element that goes holds, in page order; hinted ones only if there are no others."""
    mains, todo = [], [root]
    while todo:
        one = todo.pop()
        if one.drop:
            continue
        if one.tag in ("article", "main"):
            mains.append(one)
        elif not (one.hint and _named(one, hinted)):
            todo += [p for p in reversed(one.parts) if not isinstance(p, str)]
    return [m for m in mains if not m.hint] or mains


class Either:
    """Hashes in one of two sets, without a copy of them."""

    __slots__ = ("a", "b")

    def __init__(self, a, b):
        self.a, self.b = a, b

    def __contains__(self, h: int) -> bool:
        return h in self.a or h in self.b

    def __bool__(self) -> bool:
        return bool(self.a or self.b)


Hashes = frozenset[int] | set[int] | Either


def main_text(page: str, template: Hashes = frozenset(), running: Hashes = frozenset(), hinted: Hashes = frozenset()) -> str:
    """Main text of a page, given the hashes of its host's template subtrees.

    Those in ``running`` recur widely enough to go as running text inside a main container, too; those
    in ``hinted`` (subtrees or slots) recur at all and have a class or id that says they are no article text;
    ``hinted`` holds 0 if the host has pages enough for its counts to say so.
    """
    if not page:
        return ""
    root = parse(page)
    if template or hinted:
        hash_subtrees(root)
    mains = main_containers(root, hinted)
    inside = bool(mains)
    starts = mains or [root]
    blocks: list[list[str]] = [[]]
    # kept: inside running text that stays, so its parts do; article: inside an article
    todo2: list = [(start, False, False) for start in reversed(starts)]
    begun = {id(start) for start in starts}
    while todo2:
        p, kept, article = todo2.pop()
        if p is None:
            blocks.append([])
        elif isinstance(p, str):
            blocks[-1].append(p)
        elif p.tag in ("br", "hr"):
            blocks.append([])
        elif id(p) in begun or not (_dropped(p, inside) or p.hint and _named(p, hinted, article) or _recurs(p, inside, kept, template, running)):
            kept, article = kept or p.tag in UNITS, article or inside and p.tag == "article"
            if p.tag not in INLINE:
                blocks.append([])
                todo2.append((None, kept, article))
            todo2 += [(x, kept, article) for x in reversed(p.parts)]
    lines = (" ".join(unescaped("".join(b)).split()) for b in blocks if b)
    return " ".join(x for x in lines if x)


def unescaped(text: str) -> str:
    """Character references decoded; numbers beyond any character become U+FFFD."""
    if "&" not in text:
        return text

    def huge(m: re.Match) -> str:
        digits = (m[1] or m[2]).lstrip("0")
        return "\ufffd" if len(digits) > 7 else f"&#{'x' if m[1] else ''}{digits or 0};"

    return html_entities.unescape(_HUGE_REFERENCE.sub(huge, text))


def _dropped(one: Element, inside: bool) -> bool:
    """Whether the tag or role says so; an article's own header with its headline stays."""
    return one.drop and not (inside and one.tag == "header" and any(e.tag in HEADLINES for e in _walk(one)))


def _named(one: Element, hinted: Hashes, article: bool = False) -> bool:
    """Whether an element with a name hint goes: its subtree or slot recurs, or the host is too small to tell.

    Running text inside an article never goes for its name, nor does anything there on a small host.
    """
    if article and (one.tag in TEXT_BLOCKS or one.tag in INLINE):
        return False
    return one.hash in hinted or one.slot in hinted or not article and 0 not in hinted


def _recurs(one: Element, inside: bool, kept: bool, template: Hashes, running: Hashes) -> bool:
    """Whether an element goes as template; ``kept`` if it is a part of running text that stays."""
    if not inside or one.tag not in TEXT_BLOCKS and one.tag not in INLINE:
        return one.hash in template
    return one.tag in UNITS and not kept and one.hash in running


_HOST = r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)"
_SECTION = r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*/+([^/?#]+)/"


def template_counts(pages: DataFrame, least_pages: int = 5, least_share: float = 0.02, running_share: float = 0.25, many_pages: int = 100) -> DataFrame:
    """``(place, hash, template, running, hint)`` of subtrees that recur in a place: a ``host`` or a ``section`` of it.

    ``template`` if on at least ``least_pages`` different pages and ``least_share`` of the place's pages,
    or on ``many_pages`` of a host of any size; ``running`` if on ``least_pages`` and ``running_share``.
    ``hint``: elements with a name hint whose subtree is on two pages or more of the host, or whose slot is on
    ``least_pages``; hash 0 has it if the host has ``least_pages``. Subtrees inside main containers are counted
    by different main containers, so that an article on several pages does not make itself template.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, len(batch), 500):
                host, section, hashes, digest, kind = [], [], [], [], []
                for h, part, page in zip(*(batch.column(k).slice(lo, 500).to_pylist() for k in range(3)), strict=True):
                    if not page:
                        continue
                    found = subtrees(page)
                    host += [h] * len(found)
                    section += [part] * len(found)
                    hashes += [x for x, _ in found]
                    kind += [k for _, k in found]
                    digest += found.values()
                yield pa.RecordBatch.from_arrays([*(pa.array(x, pa.int64()) for x in (host, section, hashes, digest)), pa.array(kind, pa.int32())], ["host", "section", "hash", "page", "kind"])

    found = pages.select("host", "section", "html").mapInArrow(run, "host long, section long, hash long, page long, kind int")
    # a page that several sections hold counts in one of them
    once = found.groupBy("host", "hash", "kind", "page").agg(F.min("section").alias("section"))
    by_section = stored(few_files(once.groupBy("host", "section", "hash", "kind").agg(F.count("*").alias("n"))), "subtree-counts")
    enough = (F.col("n") >= least_pages) | (F.col("kind") == HINTED) & (F.col("n") >= 2) | (F.col("hash") == 0)
    by_host = by_section.groupBy("host", "hash", "kind").agg(F.sum("n").alias("n")).where(enough).select(F.col("host").alias("place"), "hash", "kind", "n", F.lit(True).alias("whole"))
    parts = by_section.where("section <> host").where((F.col("n") >= least_pages) & (F.col("kind") != SLOT) | (F.col("hash") == 0))
    counts = by_host.unionByName(parts.select(F.col("section").alias("place"), "hash", F.lit(PLAIN).alias("kind"), "n", F.lit(False).alias("whole")))
    total = counts.where("hash = 0").select("place", F.col("n").alias("pages"))
    often, share, whole = F.col("n") >= least_pages, F.col("n") / F.col("pages"), F.col("whole")
    content = (F.col("hash") != 0) & (F.col("kind") != SLOT)
    template = content & (often & (share >= least_share) | whole & (F.col("n") >= many_pages))
    hint = whole & ((F.col("kind") == HINTED) | often & ((F.col("kind") == SLOT) | (F.col("hash") == 0)))
    out = counts.join(total, "place").select("place", "hash", template.alias("template"), (content & often & (share >= running_share)).alias("running"), hint.alias("hint"))
    return out.where("template or hint")


#: What a counted hash stands for: a subtree, a subtree with a name hint, the slot of such a one.
PLAIN, HINTED, SLOT = 0, 1, 2


def subtrees(page: str) -> dict[tuple[int, int], int]:
    """``{(hash, kind): digest}`` of a page's subtrees and hinted slots; the digest is of the page or of the main containers that hold it.

    Hash 0 stands for the page itself.
    """
    root = parse(page)
    every = hash_subtrees(root)
    mains = main_containers(root)
    text = xxhash.xxh64_intdigest(" ".join(f"{e.hash:x}" for e in mains)) - (1 << 63)
    within = {id(e) for m in mains for e in _walk(m)}
    digest = xxhash.xxh64_intdigest(page) - (1 << 63)
    found: dict[tuple[int, int], int] = {(0, PLAIN): digest}
    for e in every:
        if e.parts and e.tag not in INLINE and e.tag not in ("#root", "html", "head", "body"):
            own = digest if id(e) not in within else text
            found.setdefault((e.hash, HINTED if e.hint else PLAIN), own)
            if e.hint:
                found.setdefault((e.slot, SLOT), own)
    return found


def extract(pages: DataFrame, broadcast_rows: int = 500_000, salts: int = 16, **params) -> DataFrame:
    """``(page_id, url, text, n_chars)`` of each row of ``pages(page_id, url, html)``.

    A null or empty page has an empty text; a null or odd url shares the host '' and has no section.
    Copies of a page count once towards its host's template. Repeated rows each keep a row; other columns are ignored.
    Templates of all hosts are broadcast only if they have at most ``broadcast_rows`` rows; else each page's
    subtrees meet them in a join (salted, since a large host's menu is on all its pages), and a page gets those it has.
    """
    spark = pages.sparkSession
    url = F.coalesce("url", F.lit(""))
    name, step = F.lower(F.regexp_extract(url, _HOST, 1)), F.regexp_extract(url, _SECTION, 1)
    host = F.xxhash64(name)
    section = F.when(step == "", host).otherwise(F.xxhash64(name, step))
    rows = pages.select("page_id", "url", F.col("html").cast("string").alias("html"), host.alias("host"), section.alias("section"))
    templates = stored(few_files(template_counts(rows, **params)), "templates")
    kinds = ("template", "running", "hint")
    small = templates.count() <= broadcast_rows
    if small:
        table: dict[int, tuple[set[int], ...]] = {}
        for r in templates.collect():
            sets = table.setdefault(r.place, (set(), set(), set()))
            for one, wanted in zip(sets, (r.template, r.running, r.hint), strict=True):
                if wanted:
                    one.add(r.hash)
        shared = spark.sparkContext.broadcast(table)
        rows = rows.select("html", "page_id", "url", "host", "section")
    else:
        shared = None
        rows = rows.withColumn("key", F.xxhash64("html", "host", "section"))  # equal pages of a place need one answer

        def hashes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for key, host, section, page in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                    own = [h for h, _ in subtrees(page)] if page else []
                    n = len(own)
                    yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in ([key] * 2 * n, [host] * n + [section] * n, own * 2)], ["key", "place", "hash"])

        has = rows.select("key", "host", "section", "html").mapInArrow(hashes, "key long, place long, hash long").withColumn("salt", F.pmod("key", F.lit(salts)).cast("int"))
        spread = templates.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
        mine = has.join(spread, ["place", "hash", "salt"]).groupBy("key").agg(*(F.collect_set(F.expr(f"if({x}, hash, null)")).alias(x) for x in kinds))
        rows = rows.join(mine, "key", "left").select("html", "page_id", "url", *kinds)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        none: tuple[frozenset[int], ...] = (frozenset(), frozenset(), frozenset())
        for batch in batches:
            page = batch.column(0).to_pylist()
            if shared is not None:
                places = [(shared.value.get(h, none), shared.value.get(s, none)) for h, s in zip(batch.column(3).to_pylist(), batch.column(4).to_pylist(), strict=True)]
                sets = [tuple(Either(x, y) for x, y in zip(*both, strict=True)) for both in places]
            else:
                sets = list(zip(*([set(v or ()) for v in batch.column(k).to_pylist()] for k in range(3, 6)), strict=True))
            text = [main_text(p, *s) for p, s in zip(page, sets, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(1).cast(pa.int64()), batch.column(2), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return rows.mapInArrow(run, "page_id long, url string, text string, n_chars long")


def run_query(spark: SparkSession, pages: DataFrame) -> DataFrame:
    return extract(pages)
