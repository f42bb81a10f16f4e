"""Main text of web pages by site style trees.

A page becomes a tree of styles: a node is an element's tag and class, and a page's elements with the same chain of styles
are one node.  Trees of pages of the same host are merged by counting, for every node, how many different pages have it,
with which sequences of child styles (its presentation) and with which texts of its own (its content).  Nodes whose
presentations and contents hardly vary from page to page are the site's furniture: their importance is the entropy of both,
in units of the number of pages, and branches of low importance are taken from each page.

A site of few pages says little, so elements whose role HTML itself tells (nav, footer, aside, form, ...) go as well, and
those with a usual name as a whole class or id.  A name that only has such a word in it (has-sidebar, site-footer) counts
where the element's text is mostly links.  Names never condemn html, body, main, headings or an outer article.  Where a page marks its article, only that is read.  Plain blocks inside the article are never judged
by importance: a site of near copies repeats its headings.
"""

from __future__ import annotations

import hashlib
import html
import re
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..storage import saved
from .common import arrow_map

#: A host needs so many different pages with a node before its importance counts.
LEAST_PAGES = 8
LEAST_IMPORTANCE = 0.3
#: How much of a branch's importance its own presentation keeps for each child style.
DECAY = 0.9
#: Deeper elements are no nodes of the tree; their texts count as their ancestor's at this depth.
MOST_DEPTH = 48
#: Models of at most so many hosts are broadcast; larger ones are joined by shuffles.
BROADCAST_HOSTS = 20_000

TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*+)>", re.DOTALL)
ATTRIBUTE = re.compile(r"""([a-zA-Z_:][-\w:.]*)\s*(?:=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
SPACES = re.compile(r"\s+")
#: Text without tags, up to the end tag.
RAW = frozenset("script style textarea title".split())
#: Never part of the text, but parsed: they end with their parent at the latest.
UNSEEN = frozenset("noscript template iframe svg audio video select button".split())
#: Those that can hold another of their kind.
NESTED = frozenset(("svg", "template"))
#: Inside svg, these hold blocks.
FOREIGN = frozenset(("foreignobject", "desc"))
OPENS = {t: re.compile(rf"<{t}(?=[\s/>])", re.IGNORECASE) for t in UNSEEN}
ENDS = {t: re.compile(rf"</{t}\s*>", re.IGNORECASE) for t in UNSEEN}
RAW_END = {t: re.compile(rf"</{t}\s*>", re.IGNORECASE) for t in RAW}
EMPTY = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var".split())
BREAKS = frozenset("br hr".split())
#: What an opening tag closes when it is open, up to the nearest of the second set.
CLOSES = {t: ("p", frozenset("div section article main aside nav header footer body td th li blockquote button".split())) for t in "p div ul ol dl table h1 h2 h3 h4 h5 h6 section article main aside nav header footer form pre blockquote figure hr address details fieldset".split()}
CLOSES |= {"li": ("li", frozenset(("ul", "ol"))), "tr": ("tr", frozenset(("table",))), "td": ("td", frozenset(("tr", "table"))), "th": ("th", frozenset(("tr", "table"))), "dt": ("dd", frozenset(("dl",))), "dd": ("dt", frozenset(("dl",))), "option": ("option", frozenset(("select",)))}
#: What ends an element that is never seen and lacks its end tag.
BLOCKS = frozenset(CLOSES) - {"option"} | {"body"}
FURNITURE_TAGS = frozenset("nav footer aside form menu dialog fieldset".split())
FURNITURE_ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog menu menubar toolbar form".split())
FURNITURE_WORDS = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner sidebar sidenav menu menus nav navbar navigation breadcrumb breadcrumbs"
    " footer masthead topbar comment comments disqus respond cookie cookies consent gdpr notice notices newsletter subscribe signup popup modal overlay share sharing"
    " social related recommended recommendations widget widgets login searchform pagination pager toolbar skip hidden".split()
)
MAIN = frozenset(("article", "main"))
#: What class and id never condemn; an article inside another (a comment, a teaser) is not exempt.
NEVER_NAMED = frozenset("html body main article h1 h2 h3 h4 h5 h6".split())
#: Names of state, not of role: has-sidebar, no-comments.
STATES = ("has-", "has_", "no-", "no_", "with-", "with_", "without-", "without_")
#: From this share of linked text on, a name with a furniture word in it counts.
HIGH_LINKS = 0.5


def signature(*parts: str) -> int:
    return int.from_bytes(hashlib.blake2b("\x1f".join(parts).encode(), digest_size=8).digest(), "big", signed=True)


@dataclass(slots=True)
class Style:
    """A node of a page's style tree."""

    key: int
    parent: int
    tag: str
    furniture: bool
    inside: bool
    plain: bool
    label: str = ""
    article: bool = False
    #: Whether its names only hint at furniture, and how many characters of its own text there are and are links.
    suspect: bool = False
    size: int = 0
    linked: int = 0
    children: dict[str, int] = field(default_factory=dict)
    blocks: list[str] = field(default_factory=list)


@dataclass(slots=True)
class Page:
    styles: list[Style]
    #: (style, text) in page order; styles -1, -2, ... are the first, second, ... of deep.
    blocks: list[tuple[int, str]]
    #: Styles below the depth limit, which are no nodes; key is the place of the ancestor at the limit.
    deep: list[Style]


def _attributes(raw: str) -> dict[str, str]:
    return {m[1].lower(): m[2] or m[3] or m[4] or "" for m in ATTRIBUTE.finditer(raw)} if raw.strip() else {}


def _named(tag: str, attrs: dict[str, str], above: Style) -> tuple[bool, bool]:
    """Whether class and id say that the element is furniture, and whether they hint at it."""
    if tag in NEVER_NAMED and not (tag == "article" and above.article):
        return False, False
    words = FURNITURE_WORDS if above.inside else FURNITURE_WORDS | {"header"}
    if above.inside:
        words = words - {"related"}
    names = attrs.get("class", "").lower().split()
    ids = attrs.get("id", "").lower().split()
    # Sections get their ids from titles.
    sure = names if tag == "section" or "section" in names else names + ids
    if not words.isdisjoint(sure):
        return True, False
    return False, any(not words.isdisjoint(re.split(r"[^a-z]+", n)) for n in names + ids if not n.startswith(STATES))


def _style_of(tag: str, attrs: dict[str, str], above: Style) -> tuple[str, bool, bool, bool]:
    """Label, furniture, plain, suspect."""
    named = f"{attrs.get('class', '')} {attrs.get('id', '')}".lower()
    furniture = tag in FURNITURE_TAGS or (tag == "header" and not above.inside) or attrs.get("role", "").lower() in FURNITURE_ROLES
    suspect = False
    if not furniture and attrs:
        sure, suspect = _named(tag, attrs, above)
        furniture = sure or "hidden" in attrs or attrs.get("aria-hidden") == "true" or "display:none" in attrs.get("style", "").replace(" ", "").lower()
    label = f"{tag}.{SPACES.sub('.', re.sub('[0-9]+', '0', named.strip()))}" if named.strip() else tag
    return label + "!" * furniture, furniture, not named.strip(), suspect and not furniture


def parse(source: str) -> Page:
    """The style tree and the blocks of text of a page; anything parses, one character after the other at most twice."""
    root = Style(signature("page"), -1, "page", False, False, True)
    styles = [root]
    deep: list[Style] = []
    # Tag, style, place in the stack of the outermost unseen element (0: none), whether a block ends that.
    stack: list[tuple[str, int, int, bool]] = [("page", 0, 0, False)]
    ahead: dict[tuple[str, bool], int] = {}
    blocks: list[tuple[int, str]] = []
    held: list[str] = []
    # How deep the open link stands, 0 without one, and the characters of held in links and in all.
    link, linked, length = 0, 0, 0

    def of(index: int) -> Style:
        return styles[index] if index >= 0 else deep[~index]

    def coming(tag: str, start: bool, at: int) -> int:
        """Where the next start or end tag of an unseen element is; each stretch is searched once."""
        if ahead.get((tag, start), -1) < at:
            m = (OPENS if start else ENDS)[tag].search(source, at)
            ahead[tag, start] = m.start() if m else size
        return ahead[tag, start]

    def hold(text: str) -> None:
        nonlocal linked, length
        held.append(text)
        length += len(text)
        linked += len(text) if link else 0

    def flush() -> None:
        nonlocal linked, length
        if held:
            text = SPACES.sub(" ", html.unescape("".join(held))).strip()
            held.clear()
            if text and not stack[-1][2]:
                style = of(stack[-1][1])
                blocks.append((stack[-1][1], text))
                (style if stack[-1][1] >= 0 else styles[style.key]).blocks.append(text)
                style.size += length
                style.linked += linked
            linked = length = 0

    at, size = 0, len(source)
    while at < size:
        tag_at = source.find("<", at)
        if tag_at < 0:
            hold(source[at:])
            break
        if tag_at > at:
            hold(source[at:tag_at])
        m = TOKEN.match(source, tag_at)
        if not m:
            if source.find(">", tag_at) < 0 and re.match(r"</?[a-zA-Z!]", source[tag_at : tag_at + 3]):
                break  # a tag that the page's end cuts off
            hold("<")
            at = tag_at + 1
            continue
        at = m.end()
        if not m[2]:
            continue
        tag = m[2].lower()
        if tag in INLINE:
            if tag == "a":
                link = 0 if m[1] else len(stack)
            continue
        flush()
        if m[1]:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i][0] == tag:
                    del stack[i:]
                    break
            link = link if link <= len(stack) else 0
            continue
        if tag in RAW:
            if not m[3].endswith("/"):
                end = RAW_END[tag].search(source, at)
                at = end.end() if end else size
            continue
        if tag == "head":
            continue  # what of it is text is raw or unseen, so any other element ends it
        if tag in BLOCKS and stack[-1][3]:
            del stack[stack[-1][2] :]
            link = link if link <= len(stack) else 0
        if tag in CLOSES:
            closes, barrier = CLOSES[tag]
            also = (closes, tag) if tag in ("td", "th", "dt", "dd") else (closes,)
            for i in range(len(stack) - 1, stack[-1][2], -1):
                if stack[i][0] in also or (tag in ("td", "th") and stack[i][0] in ("td", "th")):
                    del stack[i:]
                    break
                if stack[i][0] in barrier:
                    break
        if tag in EMPTY or m[3].endswith("/"):
            continue
        _, index, unseen, loose = stack[-1]
        if unseen or tag in UNSEEN:
            if not unseen:
                end = coming(tag, False, at)
                unseen, loose = len(stack), tag == "svg" or end == size or (tag not in NESTED and coming(tag, True, at) < end)
            stack.append((tag, index, unseen, loose and tag not in FOREIGN))
            continue
        above = of(index)
        label, furniture, plain, suspect = _style_of(tag, _attributes(m[3]), above)
        if len(stack) > MOST_DEPTH:
            kind = above.furniture or furniture, above.inside or tag in MAIN, above.article or tag == "article"
            if suspect or kind != (above.furniture, above.inside, above.article):
                deep.append(Style(index if index >= 0 else above.key, index, tag, kind[0], kind[1], False, label, kind[2], suspect))
                index = -len(deep)
            stack.append((tag, index, 0, False))
            continue
        parent, index = index, above.children.get(label)
        if index is None:
            index = above.children[label] = len(styles)
            styles.append(Style(signature(str(above.key), label), parent, tag, above.furniture or furniture, above.inside or tag in MAIN, plain and (above.plain or tag in MAIN), label, above.article or tag == "article", suspect))
        stack.append((tag, index, 0, False))
    flush()
    return Page(styles, blocks, deep)


def _mostly_links(styles: list[Style], above: list[int]) -> list[bool]:
    """Of each style, whether its names hint at furniture and what is below it is mostly links."""
    size, linked = [s.size for s in styles], [s.linked for s in styles]
    for i in range(len(styles) - 1, 0, -1):
        size[above[i]] += size[i]
        linked[above[i]] += linked[i]
    return [s.suspect and linked[i] >= HIGH_LINKS * size[i] > 0 for i, s in enumerate(styles)]


def main_text(page: Page, dropped: frozenset[int] | set[int]) -> str:
    """Blocks outside furniture and outside branches of low importance; those of the article, where there is one."""
    nodes = len(page.styles)
    styles = page.styles + page.deep
    place = lambda i: i if i >= 0 else nodes + ~i
    above = [0, *(place(s.parent) for s in styles[1:])]
    out = [s.furniture for s in styles]
    lists = _mostly_links(styles, above) if any(s.suspect for s in styles) else out
    for i, s in enumerate(styles):
        if i and not out[i]:
            out[i] = out[above[i]] or lists[i] or (i < nodes and s.key in dropped and not (s.inside and s.plain) and s.tag not in ("html", "body", *MAIN))
    kept = [(place(i), t) for i, t in page.blocks if not out[place(i)]]
    inside = [t for i, t in kept if styles[i].inside]
    return " ".join(inside or [t for _, t in kept])


def host_of(url: Column) -> Column:
    """Lower-case host of a url, without user and port; a null url counts as empty."""
    return F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^(?:[a-zA-Z][a-zA-Z0-9+.-]*:)?//(?:[^/?#@]*@)?([^/?#:]*)", 1))


NODE = "host string, page long, key long, above array<long>, children int, look long, words long"


def style_nodes(pages: DataFrame) -> DataFrame:
    """A row for each style node of each page: its key, itself and its ancestors, its presentation and its content."""

    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            rows: dict[str, list] = {k: [] for k in ("host", "page", "key", "above", "children", "look", "words")}
            for host, source in zip(part.column("host").to_pylist(), part.column("html").to_pylist(), strict=True):
                page = parse(source)
                whole = signature(*(t for _, t in page.blocks))
                chains: list[list[int]] = []
                for s in page.styles:
                    chains.append([*(chains[s.parent] if s.parent >= 0 else ()), s.key])
                    values = host, whole, s.key, chains[-1], len(s.children), signature(*s.children), signature(*s.blocks) if s.blocks else None
                    for name, v in zip(rows, values, strict=True):
                        rows[name].append(v)
            kinds = (pa.string(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.int32(), pa.int64(), pa.int64())
            return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(rows.values(), kinds, strict=True)], list(rows))

        return each

    return arrow_map(pages, "html", kernel, NODE)


def merged_trees(nodes: DataFrame) -> DataFrame:
    """A row for each node of each site's merged tree: its ancestors, most child styles and, of its presentation (look) and
    content (words), the different pages that have it and its entropy over them in units of their number."""
    own = ["host", "key", "above"]
    kinds = F.array(F.struct(F.lit("look").alias("kind"), F.col("look").alias("sig")), F.struct(F.lit("words").alias("kind"), F.col("words").alias("sig")))
    seen = nodes.distinct().select(*own, "children", F.explode(kinds).alias("f")).filter("f.sig is not null")
    counts = seen.groupBy(*own, F.col("f.kind").alias("kind"), F.col("f.sig").alias("sig")).agg(F.count(F.lit(1)).alias("n"), F.max("children").alias("children"))
    sums = []
    for kind in ("look", "words"):
        n = F.when(F.col("kind") == kind, F.col("n"))
        sums += [F.sum(n).alias(f"{kind}_pages"), F.sum(n * F.log(n)).alias(f"{kind}_nlogn")]
    total = counts.groupBy(*own).agg(F.max("children").alias("children"), *sums)
    return total.select(*own, "children", *(c for kind in ("look", "words") for c in (F.col(f"{kind}_pages"), _entropy(F.col(f"{kind}_pages"), F.col(f"{kind}_nlogn")).alias(f"{kind}_entropy"))))


def _entropy(pages: Column, nlogn: Column) -> Column:
    return F.when(pages > 1, 1 - nlogn / (pages * F.log(pages))).otherwise(F.when(pages.isNotNull(), F.lit(1.0)))


def importance(nodes: DataFrame) -> DataFrame:
    """(host, key, pages, importance) of every node of every site's merged tree.

    A branch is worth its own presentation, less the more child styles it has, and what the texts below it are worth."""
    trees = saved(merged_trees(nodes))
    below = trees.filter("words_pages is not null").select("host", F.explode("above").alias("key"), "words_pages", "words_entropy")
    content = below.groupBy("host", "key").agg((F.sum(F.col("words_pages") * F.col("words_entropy")) / F.sum("words_pages")).alias("content"))
    share = F.pow(F.lit(DECAY), F.col("children").cast("double"))
    worth = F.when(F.col("content").isNull(), F.col("look_entropy")).when(F.col("children") == 0, F.col("content")).otherwise((1 - share) * F.col("look_entropy") + share * F.col("content"))
    return trees.join(content, ["host", "key"], "left").select("host", "key", F.col("look_pages").alias("pages"), worth.alias("importance"))


def site_models(pages: DataFrame) -> DataFrame:
    """(host, dropped): the keys of low importance of each host that has any."""
    low = importance(style_nodes(pages)).filter((F.col("pages") >= LEAST_PAGES) & (F.col("importance") < LEAST_IMPORTANCE))
    return low.groupBy("host").agg(F.sort_array(F.collect_set("key")).alias("dropped"))


def extract_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(page_id, url, text) of every row.

    A null html counts as empty and has an empty text; rows with equal or null ids stay apart; other columns are ignored;
    an empty table gives an empty result.  Many copies of a page count as one when a site's tree is made."""
    slim = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), host_of(F.col(url_col)).alias("host"), F.coalesce(F.col(html_col), F.lit("")).alias("html"))
    models = saved(site_models(slim.select("host", "html")))
    small = models.limit(BROADCAST_HOSTS + 1).count() <= BROADCAST_HOSTS and (models.agg(F.max(F.size("dropped"))).first()[0] or 0) * BROADCAST_HOSTS <= 1 << 23
    with_model = slim.join(F.broadcast(models) if small else models, "host", "left")

    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            text = [main_text(parse(source), set(dropped or ())) for source, dropped in zip(part.column("html").to_pylist(), part.column("dropped").to_pylist(), strict=True)]
            return pa.RecordBatch.from_arrays([part.column("page_id"), part.column("url"), pa.array(text, pa.string())], ["page_id", "url", "text"])

        return each

    kind = dict(slim.dtypes)
    return arrow_map(with_model.select("page_id", "url", "html", "dropped"), "html", kernel, f"page_id {kind['page_id']}, url {kind['url']}, text string")
