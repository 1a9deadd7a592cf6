"""Main text of web pages by consensus of a host's pages.

Every page scores its containers: how much of the page's running text a container holds, and how
much of what it holds is running text. Containers are named by their generalised path (tags and
classes from the root, digits folded; the root itself is one), so that pages of one template agree.
Names such as "comments" speak against an element, but its text decides: see ``settle``. Spark sums the scores
per host and path, and each page is then extracted again from the path that won on its host; a
page that lacks it uses its own best container. Votes are few rows per page and are summed before
the shuffle. Pages of hosts with a large share are not shuffled at all.

Nulls: null html gives the empty text; a null url belongs to the host "". Markup that never ends
reaches to the end of the page, but a head ends before the first thing that cannot stand in it. Pages that repeat are extracted each.
Other columns of the table are not read, whatever their names. Empty tables give empty tables.
"""

from __future__ import annotations

import html as entities
import re
from collections import defaultdict

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqphrase.llm.common import ddl_type, stage_table, trimmed

# Fixed values of HTML: elements without end tag, with unparsed content, and that break a line of text.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = ("script", "style", "noscript", "template", "svg", "iframe", "object", "canvas", "math", "textarea", "select", "button", "audio", "video", "title")
#: What may stand in a head; anything else ends it.
IN_HEAD = frozenset("html head base basefont bgsound link meta".split())
BLOCK = frozenset("address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
CONTAINER = frozenset("article body center div main section table tbody td tr blockquote".split())
ENDS_P = BLOCK - {"html", "body"}
#: What a start tag closes when it is still open, up to the named barriers.
IMPLIED = {"li": ({"li"}, {"ul", "ol", "menu"}), "dt": ({"dt", "dd"}, {"dl"}), "dd": ({"dt", "dd"}, {"dl"}), "tr": ({"tr", "td", "th"}, {"table"}), "td": ({"td", "th"}, {"tr", "table"}), "th": ({"td", "th"}, {"tr", "table"})}
#: Elements and words of class, id or role that mark what is not the article.
SKIP_TAGS = frozenset("nav aside footer form menu dialog header".split())
SKIP_WORDS = frozenset(
    "ad ads adv advert adverts advertisement advertising sponsor sponsored promo promotion banner nav navbar navigation menu breadcrumb breadcrumbs sidebar aside footer header masthead "
    "cookie cookies consent gdpr notice notices popup modal newsletter subscribe subscription signup login share sharing social related recommended comment comments reply replies respond disqus discussion pagination pager toolbar widget contentinfo complementary search".split()
)
MARKUP = re.compile(r"<!--.*?(?:-->|\Z)|<(?P<raw>" + "|".join(RAW) + r")(?=[\s/>])[^>]*?(?:/>|>.*?(?:</(?P=raw)\s*>|\Z))|<(?P<end>/)?(?P<tag>[a-zA-Z][\w:-]*)(?P<rest>(?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|<[!?/][^>]*(?:>|\Z)", re.S | re.I)
ATTRIBUTE = re.compile(r"""\b(class|id|role|hidden|aria-hidden)\s*(?:=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+)))?""", re.I)
#: A host with at least one part in so many of all pages is hot; there can be no more hot hosts than that.
HOT_SHARE = 2048
HOST = r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]*)"


#: How much an element's name speaks against it; only hidden elements and heads are left out whatever they hold.
NO_DOUBT, OF_TEXT, WEAK, STRONG = range(4)
#: Elements of running text, and words that are subjects of sections as well.
TEXT_TAGS = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd pre blockquote figcaption figure td th tr tbody table caption".split())
SUBJECTS = frozenset("discussion related notice notices search promotion replies comment sharing complementary".split())


class Node:
    """An open element; ``doubts`` are it and the elements around it whose names speak against them."""

    __slots__ = ("tag", "path", "hidden", "link", "doubt", "doubts", "text", "plain", "skip")

    def __init__(self, tag, path, hidden, link, doubt=NO_DOUBT, around=()):
        self.tag, self.path, self.hidden, self.link, self.doubt, self.text, self.plain, self.skip = tag, path, hidden, link, doubt, 0, 0, hidden
        self.doubts = (*around, self) if doubt else around


def classes_of(rest: str) -> tuple[str, bool, int]:
    """Generalised class part of a path, whether the element is hidden, and how much its name speaks against it.

    Strong: a whole name of class, id or role consists of skip words; weak: some of its words are.
    """
    if not rest or "=" not in rest and "hidden" not in rest:
        return "", False, NO_DOUBT
    name, hidden, doubt, subject = "", False, NO_DOUBT, False
    for key, a, b, c in ATTRIBUTE.findall(rest):
        key, value = key.lower(), (a or b or c).lower()
        if key == "hidden" or key == "aria-hidden" and value == "true":
            hidden = True
        elif key in ("class", "id", "role"):
            for one in value.split():
                words = {w for w in re.split(r"[^a-z]+", one) if w}
                if not SKIP_WORDS.isdisjoint(words):
                    doubt = max(doubt, STRONG if words <= SKIP_WORDS else WEAK)
            if key == "class":
                name = "".join("." + re.sub(r"\d+", "0", w) for w in sorted(value.split()))
    return name, hidden, doubt


def doubt_of(tag: str, rest: str, doubt: int, inside: list[Node]) -> int:
    """An element's doubt by its name, weaker for running text and for sections of an article named after a subject."""
    if tag in ("html", "body"):
        return NO_DOUBT
    if tag in SKIP_TAGS:
        return WEAK if tag == "form" else STRONG
    if not doubt or tag in TEXT_TAGS:
        return min(doubt, OF_TEXT)
    if tag == "section" and any(n.tag in ("article", "main") for n in inside):
        values = " ".join(a or b or c for key, a, b, c in ATTRIBUTE.findall(rest) if key.lower() in ("class", "id", "role")).lower()
        return OF_TEXT if SKIP_WORDS.intersection(re.split(r"[^a-z]+", values)) <= SUBJECTS else doubt
    return doubt


def settle(blocks: list, nodes: list[Node]) -> list:
    """Decides from what doubted elements hold which are skipped; blocks then say so.

    Running text is skipped where links make half of it; a weak doubt, where the element does not
    hold most of the page's plain text; a strong one, where it does not hold more than three
    quarters, or an article or main beside it has plain text of its own.
    """
    total = article = 0
    for text, chain, top, linked in blocks:
        if not top.hidden:
            plain = len(text) - linked
            total += plain
            if all(d.doubt != STRONG for d in top.doubts):
                article += plain * any(n.tag in ("article", "main") for n in chain)
            for d in top.doubts:
                d.text += len(text)
                d.plain += plain

    def out(d: Node) -> bool:
        if d.doubt == OF_TEXT:
            return 2 * d.plain < d.text or not d.plain
        return 2 * d.plain <= total if d.doubt == WEAK else 4 * d.plain <= 3 * total or article > 0

    known: dict[int, bool] = {}

    def skipped(n: Node) -> bool:
        if n.hidden:
            return True
        for d in n.doubts:
            if id(d) not in known:
                known[id(d)] = out(d)
        return any(known[id(d)] for d in n.doubts)

    for n in nodes:
        n.skip = skipped(n)
    return [(text, chain, skipped(top), linked) for text, chain, top, linked in blocks]


def blocks_of(page: str):
    """(blocks, nodes): blocks are (text, chain of open containers, skipped, characters in links), in page order."""
    root = Node("", "", False, False)
    stack = [root]
    blocks, nodes, piece, linked = [], [root], [], 0

    def flush():
        nonlocal piece, linked
        if piece:
            text = " ".join(entities.unescape("".join(piece)).split())
            if text:
                top = stack[-1]
                blocks.append((text, [n for n in stack if n is root or n.tag in CONTAINER], top, min(linked, len(text))))
            piece, linked = [], 0

    def close(k: int):
        if any(n.tag in BLOCK for n in stack[k:]):
            flush()
        del stack[k:]

    def end_head():
        k = next((i for i in range(len(stack) - 1, 0, -1) if stack[i].tag == "head"), 0)
        if k:
            flush()
            close(k)

    at = 0
    for m in MARKUP.finditer(page):
        if m.start() > at:
            if stack[-1].tag == "head" and page[at : m.start()].strip():
                end_head()
            piece.append(page[at : m.start()])
            linked += (m.start() - at) * stack[-1].link
        at = m.end()
        tag = m["tag"]
        if tag is None:
            if m["raw"]:
                piece.append(" " if m["raw"].lower() in ("button", "select") else "")
            continue
        tag = tag.lower()
        if m["end"]:
            k = next((i for i in range(len(stack) - 1, 0, -1) if stack[i].tag == tag), 0)
            if k:
                barrier = next((i for i in range(len(stack) - 1, k, -1) if stack[i].tag in CONTAINER and tag not in BLOCK), 0)
                if not barrier:
                    close(k)
            continue
        if tag not in IN_HEAD:
            end_head()
        if tag in BLOCK:
            flush()
        if tag == "br" or tag in VOID:
            piece.append(" " if tag in ("br", "hr", "wbr", "img") and tag != "wbr" else "")
            continue
        if tag in ENDS_P:
            k = next((i for i in range(len(stack) - 1, 0, -1) if stack[i].tag == "p" or stack[i].tag in CONTAINER), 0)
            if k and stack[k].tag == "p":
                close(k)
        if tag in IMPLIED:
            shut, barrier = IMPLIED[tag]
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag in barrier:
                    break
                if stack[k].tag in shut:
                    close(k)
                    break
        if m["rest"].endswith("/") and tag not in BLOCK:
            continue
        name, hidden, doubt = classes_of(m["rest"])
        top = stack[-1]
        hidden = tag not in ("html", "body") and (hidden or tag == "head")
        node = Node(tag, f"{top.path}/{tag}{name}" if tag in BLOCK else top.path, top.hidden or hidden, top.link or tag == "a", doubt_of(tag, m["rest"], doubt, stack), top.doubts)
        stack.append(node)
        if tag in CONTAINER:
            nodes.append(node)
    if at < len(page):
        if page[at:].strip():
            end_head()
        piece.append(page[at:])
    flush()
    return settle(blocks, nodes), nodes


def votes(page: str) -> dict[str, float]:
    """Score of each container path: the harmonic mean of coverage and purity of running text."""
    return scores_of(blocks_of(page)[0])


def scores_of(blocks: list) -> dict[str, float]:
    good, every, total = defaultdict(int), defaultdict(int), 0
    for text, chain, skip, linked in blocks:
        plain = 0 if skip else len(text) - linked
        total += plain
        for path in {n.path for n in chain}:
            good[path] += plain
            every[path] += len(text)
    out = {}
    for path, g in good.items():
        if g:
            coverage, purity = g / total, g / every[path]
            lift = 1.25 if re.match(r"(article|main)\b", path.rpartition("/")[2]) else 1.0
            out[path] = 2 * coverage * purity / (coverage + purity) * lift
    return out


def best_path(scores: dict[str, float]) -> str | None:
    """Highest score; of equal ones the deepest, then the first by name."""
    return min(scores, key=lambda p: (-round(scores[p], 9), -p.count("/"), p)) if scores else None


def main_text(page: str, path: str | None) -> str:
    """Blocks inside containers of ``path`` that are not marked as something else; all such blocks of the page where no path has any."""
    blocks, nodes = blocks_of(page)
    if path is None or all(n.path != path or n.skip for n in nodes):
        path = best_path(scores_of(blocks))
    chosen = [text for text, chain, skip, _ in blocks if not skip and any(n.path == path for n in chain)]
    return "\n\n".join(chosen or [text for text, _, skip, _ in blocks if not skip])


def host_of(url_col: str):
    return F.lower(F.coalesce(F.regexp_extract(F.col(url_col), HOST, 1), F.lit("")))


def host_votes(pages: DataFrame, url_col: str = "url", html_col: str = "html") -> DataFrame:
    """``host``, ``path``, ``score``, ``pages``: votes summed over all pages of a host."""

    def run(batches):
        held: dict[tuple[str, str], list[float]] = {}
        for b in batches:
            for host, page in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                for path, s in votes(page).items():
                    at = held.setdefault((host, path), [0.0, 0])
                    at[0] += s
                    at[1] += 1
            if len(held) > 100_000:
                yield listed(held)
                held = {}
        yield listed(held)

    def listed(held):
        return pa.RecordBatch.from_arrays([pa.array([k[0] for k in held], pa.string()), pa.array([k[1] for k in held], pa.string()), pa.array([v[0] for v in held.values()], pa.float64()), pa.array([v[1] for v in held.values()], pa.int64())], names=["host", "path", "score", "pages"])

    given = pages.select(host_of(url_col).alias("host"), F.coalesce(F.col(html_col), F.lit("")).alias("html"))
    return given.mapInArrow(trimmed(run), "host string, path string, score double, pages bigint").groupBy("host", "path").agg(F.sum("score").alias("score"), F.sum("pages").alias("pages"))


def winning_paths(summed: DataFrame) -> DataFrame:
    """One ``path`` per ``host``: the highest sum, then the deepest path, then its name."""
    depth = F.size(F.split("path", "/"))
    best = F.max_by("path", F.struct(F.round("score", 6), depth, "path"))
    return summed.groupBy("host").agg(best.alias("path"))


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", hot_share: int = HOT_SHARE) -> DataFrame:
    """One row per page: id, url, text, n_chars.

    Hosts with at least 1 / ``hot_share`` of all pages are at most ``hot_share`` hosts, so their paths are
    broadcast and their pages stay where they are; pages of the other hosts, none of which can fill a task, are
    shuffled to their paths.
    """
    hosted = pages.select(host_of(url_col).alias("__host"))
    sizes = hosted.groupBy("__host").agg(F.count(F.lit(1)).alias("__n"))
    total = hosted.count()
    winners = stage_table(winning_paths(host_votes(pages, url_col, html_col)).select(F.col("host").alias("__host"), F.col("path").alias("__path")), "op2-winners")
    hot = stage_table(sizes.where(F.col("__n") * hot_share >= total).join(winners, "__host", "left"), "op2-hot")
    given = pages.select(F.col(id_col), F.col(url_col), F.coalesce(F.col(html_col), F.lit("")).alias("__html"), host_of(url_col).alias("__host"))
    wanted = [id_col, url_col, "__html", "__path"]
    joined = given.join(F.broadcast(hot), "__host").select(wanted)
    if (hot.agg(F.sum("__n")).first()[0] or 0) < total:
        cold = given.join(F.broadcast(hot.select("__host")), "__host", "left_anti")
        joined = joined.unionAll(cold.join(winners, "__host", "left").select(wanted))

    def run(batches):
        for b in batches:
            text = [main_text(page, path) for page, path in zip(b.column(2).to_pylist(), b.column(3).to_pylist())]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(text, pa.string()), pa.array(map(len, text), pa.int64())], names=[id_col, url_col, "text", "n_chars"])

    return joined.mapInArrow(trimmed(run), f"`{id_col}` {ddl_type(pages, id_col)}, `{url_col}` {ddl_type(pages, url_col)}, text string, n_chars bigint")
