"""HTML extraction by consensus host paths."""

from __future__ import annotations

import html
import re
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trigraph.llm import common

#: What HTML calls void, whose content is no markup, and what never holds main text.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title iframe template object xmp".split())
SKIPPED = frozenset("nav header footer aside form button select dialog menu head script style textarea title iframe template object xmp".split())
BLOCKS = frozenset("address article aside blockquote body br caption center dd details div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html li main nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
CONTAINERS = frozenset("article body center div main section td header".split())
#: Elements that are judged by the names in their class, id and role; headings, paragraphs and inline elements never are.
JUDGED = frozenset("div section center ul ol dl header".split())
#: Elements of which only names of adverts and reader comments tell.
PARTS = frozenset("table li figure details".split())
#: Names of boilerplate and reader comments; and words that may stand beside them in one name without changing it.
MARKS = frozenset("ad ads advert adverts advertisement advertisements adsense banner breadcrumb breadcrumbs comment comments commentlist consent cookie cookies disqus footer masthead menu modal nav navbar navigation newsletter notice notices pagination popup promo promoted promotion related reply replies share sharing sidebar signup social sponsor sponsored subscribe subscription toolbar widget widgets".split())
BESIDE = frozenset("site page main top bottom left right upper lower box area bar wrap wrapper container inner outer list block section slot unit link links button buttons global primary secondary tertiary item items form posts thread reader readers user users and the of gdpr privacy email mail media by body text zone panel".split())
#: Names of reader comments: they mark an article element as well.
REPLIES = frozenset("comment comments commentlist reply replies".split())
ADVERTS = frozenset("ad ads advert adverts advertisement advertisements adsense sponsored".split())
ROLES = frozenset("navigation banner contentinfo complementary search dialog alertdialog menu menubar".split())
#: Names of a header: boilerplate unless it stands within the article and holds a heading.
HEADS = frozenset(["header"])
#: Tags that close an open element of the same kind before them.
CLOSES = {"p": BLOCKS - {"br"}, "li": {"li"}, "td": {"td", "th", "tr"}, "th": {"td", "th", "tr"}, "tr": {"tr"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "option": {"option"}}
TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^<>\"']|\"[^\"]*(?:\"|\Z)|'[^']*(?:'|\Z))*)(?:>|(?=<)|\Z)", re.S)
NAMED = re.compile(r"\b(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", re.I)
#: Names of what holds an article where there is no such element.
STORY = frozenset("article post entry story content".split())
#: What an element that is named as boilerplate may hold that shows it to be a wrapper: reader comments are articles at times.
WRAPPED = {"mark": re.compile(r"<(?:main|article)\b|\bitemprop\s*=\s*[\"']?articleBody", re.I), "reply": re.compile(r"<main\b|\bitemprop\s*=\s*[\"']?articleBody", re.I)}
HEADING = re.compile(r"<h[1-3]\b", re.I)
#: Of what a container holds, the part that an inner one must hold to stand for it; the most text of its own that it may then lose.
NEARLY, OWN = 0.8, 0.02
#: Bytes of the hosts' winning paths up to which they are broadcast; larger tables are joined, hot hosts split by the adaptive plan.
PATH_BYTES = 32 << 20
SCHEMA = "page_id long, url string, text string, n_chars long"


@lru_cache(maxsize=4096)
def boilerplate(name: str, words: frozenset[str] = MARKS) -> bool:
    """Whether a class or id names boilerplate: one of the words, alone or beside words that don't change it (ad-slot, site-footer).

    A name that says something else too (article-header, social-impact) doesn't."""
    parts = [x for x in re.split(r"[^a-z]+", re.sub(r"([a-z])([A-Z])", r"\1-\2", name).lower()) if x]
    return any(x in words for x in parts) and all(x in words or x in BESIDE for x in parts)


def label(tag: str, attributes: str) -> tuple[str, str, bool]:
    """The element's generalised step in a path, tag and classes with digits levelled; why it may be boilerplate; whether it holds an article.

    The reasons: "tag" and "mark", by its tag or a name; "reply", a name of reader comments; "head", a header; "" for none."""
    step, why, story = tag, "head" if tag == "header" else "tag" if tag in SKIPPED else "", tag in ("article", "main")
    if not attributes or tag not in BLOCKS:
        return step, why, story
    for m in NAMED.finditer(attributes):
        names = html.unescape(m[2] or m[3] or m[4] or "").split()
        if m[1].lower() == "class" and names:
            step = f"{tag}." + ".".join(re.sub(r"\d+", "0", c) for c in sorted(x.lower() for x in names))
        if m[1].lower() == "role":
            why = "mark" if not why and tag in JUDGED and not ROLES.isdisjoint(x.lower() for x in names) else why
            continue
        story = story or tag in JUDGED and any(boilerplate(x, STORY) for x in names)
        if why in ("", "head"):
            words = ADVERTS if tag in PARTS else MARKS if tag in JUDGED else frozenset()
            if tag in JUDGED | PARTS | {"article"} and any(boilerplate(x, REPLIES) for x in names):
                why = "reply"
            elif any(boilerplate(x, words) for x in names):
                why = "mark"
            elif tag in JUDGED and any(boilerplate(x, HEADS) for x in names):
                why = "head"
    return step, why, story


@lru_cache(maxsize=64)
def _pairs(tag: str) -> re.Pattern:
    return re.compile(rf"<(/?){tag}\b[^>]*>", re.I)


@lru_cache(maxsize=64)
def _end(tag: str) -> re.Pattern:
    return re.compile(rf"</{tag}\s*>", re.I)


def end_of(tag: str, source: str, at: int, before: bool = False) -> int | None:
    """Where the element that began before at ends, or (before) its end tag begins, by counting its own tag; None if it is never closed."""
    depth = 1
    for m in _pairs(tag).finditer(source, at):
        depth += -1 if m[1] else 1
        if not depth:
            return m.start() if before else m.end()
    return None


class Page:
    """The blocks of text of a page in order, each with its container; boilerplate is left out.

    Containers are numbered as they open. An element that is named as boilerplate is left out with all that it holds, unless
    it holds the article itself; a header that stands within the article and holds a heading stays."""

    def __init__(self, source: str, measure: bool = False):
        """measure: keeps of each block's text only as many blanks as it has characters, for the scores."""
        self._measure = measure
        self.blocks: list[tuple[str, int, int]] = []  # text, number of the container, characters within links
        self.paths: list[str] = [""]
        self.parents: list[int] = [-1]
        self.tags: list[str] = [""]
        self.titles: list[int] = []  # the containers of the h1 headings
        self._words: list[str] = []
        self._links = 0
        self._read(source)

    def _flush(self, container: int) -> None:
        if self._words:
            text = "".join(self._words)
            text = " " * len(text.strip()) if self._measure else " ".join((html.unescape(text) if "&" in text else text).split())
            if text:
                self.blocks.append((text, container, self._links))
            self._words, self._links = [], 0

    def _read(self, source: str) -> None:
        stack: list[tuple[str, str, int, bool]] = []  # tag, path, container, whether within the article
        path, container, inside, links = "", 0, False, 0
        at = 0
        while (m := TOKEN.search(source, at)) is not None:
            if m.start() > at:
                self._words.append(source[at : m.start()])
                self._links += (m.start() - at) * (links > 0)
            at = m.end()
            if m[2] is None:
                if m[0].startswith("<![CDATA["):
                    self._words.append(html.escape(m[0][9:].removesuffix("]]>")))
                continue
            tag = m[2].lower()
            if tag in BLOCKS or tag in ("head", "dialog", "menu"):
                self._flush(container)
            if m[1]:
                depth = next((k for k in range(len(stack) - 1, -1, -1) if stack[k][0] == tag), None)
                if depth is not None and not (tag not in CONTAINERS and any(x[0] in ("article", "main", "td") for x in stack[depth + 1 :])):
                    links -= sum(x[0] == "a" for x in stack[depth:])
                    del stack[depth:]
                    _, path, container, inside = stack[-1] if stack else ("", "", 0, False)
                continue
            if tag in VOID:
                continue
            for k in range(len(stack) - 1, -1, -1):
                if tag in CLOSES.get(stack[k][0], ()):
                    links -= sum(x[0] == "a" for x in stack[k:])
                    del stack[k:]
                    _, path, container, inside = stack[-1] if stack else ("", "", 0, False)
                    break
                if stack[k][0] in CONTAINERS or stack[k][0] in ("table", "ul", "ol", "dl"):
                    break
            step, why, story = label(tag, m[3])
            if tag in RAW and not m[3].rstrip().endswith("/"):
                end = _end(tag).search(source, at)
                at = end.end() if end else len(source)
                continue
            if m[3].rstrip().endswith("/") and tag not in BLOCKS:
                continue
            if why:
                end = end_of(tag, source, at)
                if end is None and stack:  # never closed: as far as its parent goes
                    end = end_of(stack[-1][0], source, at, before=True)
                end = len(source) if end is None else end
                kept = inside and HEADING.search(source, at, end) if why == "head" else WRAPPED[why].search(source, at, end) if why in WRAPPED else None
                if not kept:
                    at = end
                    continue
            if tag == "h1":
                self.titles.append(container)
            if tag in BLOCKS:
                path = f"{path}>{step}"
            inside = inside or story
            if tag in CONTAINERS:
                self.paths.append(path)
                self.parents.append(container)
                self.tags.append(tag)
                container = len(self.paths) - 1
            links += tag == "a"
            stack.append((tag, path, container, inside))
        if at < len(source):
            self._words.append(source[at:])
        self._flush(container)

    def scores(self) -> tuple[list[float], list[float]]:
        """For each container the characters of its own and of all that it holds, those within links counting against them."""
        own = [0.0] * len(self.paths)
        for text, container, linked in self.blocks:
            own[container] += max(0, len(text) - 2 * linked)
        held = own[:]
        for k in range(len(held) - 1, 0, -1):
            held[self.parents[k]] += held[k]
        return own, held

    def _inside(self, path: str) -> list[bool]:
        inside = [False] * len(self.paths)
        for k, own in enumerate(self.paths):
            inside[k] = own == path or k > 0 and inside[self.parents[k]]
        return inside

    def text(self, path: str | None) -> str | None:
        """The blocks within all containers of that path, joined by line feeds; None if the page has no such container."""
        inside = self._inside(path)
        if not any(inside):
            return None
        return "\n".join(text for text, container, _ in self.blocks if inside[container])

    def best(self) -> tuple[str, float]:
        """The path of the main text, and how much it holds.

        The article elements of one path that hold most text, else the main element, else what is found from the root down:
        an inner container stands for its outer one while it holds nearly all of its text and the outer one has hardly any of
        its own, nor the title beside it. From there up again, as long as the outer container holds the title that the inner
        one lacks, or a tenth of its text directly; the body itself is reached from above only."""
        own, held = self.scores()
        won = 0
        for tag in ("article", "main"):
            sums: dict[str, float] = {}
            first: dict[str, int] = {}
            for k, name in enumerate(self.tags):
                if name == tag:
                    sums[self.paths[k]] = sums.get(self.paths[k], 0.0) + held[k]
                    first.setdefault(self.paths[k], k)
            if sums and (most := max(sums.items(), key=lambda x: (x[1], x[0])))[1] >= held[0] / 4 > 0:
                won = first[most[0]]
                break
        if not won:
            while inner := self._within(won, own, held):
                won = inner
        k = self.parents[won]
        while k > 0 and self.tags[k] != "body":
            if k in self.titles and not self._titled(won) or 10 * own[k] >= held[won]:
                won = k
            k = self.parents[k]
        return self.paths[won], held[won]

    def _titled(self, container: int) -> bool:
        """Whether an h1 stands within the container."""
        for k in self.titles:
            while k > container:
                k = self.parents[k]
            if k == container:
                return True
        return False

    def _within(self, outer: int, own: list[float], held: list[float]) -> int:
        """The inner container that can stand for the outer one; 0 if there is none."""
        inner = max((k for k in range(outer + 1, len(held)) if self.parents[k] == outer), key=lambda k: held[k], default=0)
        if not inner or held[inner] < NEARLY * held[outer] or own[outer] > OWN * held[outer]:
            return 0
        return inner if self._titled(inner) or not self._titled(outer) else 0


def host_of(url):
    """The host of a URL column in lower case, without user, port; empty where there is none."""
    return F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1))


def vote(pages: DataFrame) -> DataFrame:
    """host, path: the container path that wins each host.

    Each page votes for its best container, the weight its text on a log scale; a host's path with the largest sum wins,
    ties going to the smaller path. Votes are summed before they are shuffled, so a host of many pages costs no more."""

    def work(batch: pa.RecordBatch) -> dict:
        best = [Page(x, measure=True).best() for x in batch["html"].to_pylist()]
        return {"host": batch["host"], "path": [p for p, _ in best], "score": [s for _, s in best]}

    schema = pa.schema([("host", pa.string()), ("path", pa.string()), ("score", pa.float64())])
    ballots = pages.select(host_of(F.col("url")).alias("host"), common.whole_text("html").alias("html")).mapInArrow(common.by_chunks(lambda: work, schema), "host string, path string, score double")
    sums = ballots.where("score > 0").groupBy("host", "path").agg(F.sum(F.round(F.log2(F.col("score") + 1) * 1024).cast("long")).alias("weight"))
    return sums.groupBy("host").agg(F.min(F.struct(-F.col("weight"), "path")).alias("won")).select("host", F.col("won.path").alias("path"))


def extract(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every page, re-extracted by the winning path of its host.

    A page without that path, or where it holds less than a quarter of what the page's own best container does, falls back on
    the latter. Null and empty pages give empty texts; repeated rows come out repeated; a null url has the host "". An empty
    table gives no rows; a page of any length is parsed whole, by itself; other columns are ignored. The hosts' paths are
    broadcast if they are small (PATH_BYTES, counted), so that no page is moved."""
    common.ready(pages.sparkSession)
    won = common.cut(vote(pages))
    size = won.agg(F.sum(F.octet_length("host") + F.octet_length("path") + 64)).first()[0] or 0
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", host_of(F.col("url")).alias("host"), common.whole_text("html").alias("html"))

    def work(batch: pa.RecordBatch) -> dict:
        texts = []
        for source, path in zip(batch["html"].to_pylist(), batch["path"].to_pylist(), strict=True):
            page = Page(source)
            text = page.text(path) if path else None
            own, score = page.best()
            if not text or own != path and 4 * len(text) < score:
                text = page.text(own)
            texts.append(text or "")
        return {"page_id": batch["page_id"], "url": batch["url"], "text": texts, "n_chars": [len(t) for t in texts]}

    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("text", pa.string()), ("n_chars", pa.int64())])
    met = rows.join(F.broadcast(won) if size <= PATH_BYTES else won, "host", "left")
    return met.select("page_id", "url", "html", "path").mapInArrow(common.by_chunks(lambda: work, schema), SCHEMA)


def op5_host_path_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(common.table(spark, sf_dir, "pages"))
