"""Main text of web pages, by suffix arrays over each host and by the elements of the page.

A page becomes blocks of text in page order.  The elements around a block say
whether it belongs to an article, to the main element, to furniture (menus,
headers, footers, sidebars, notices, adverts, forms, scripts, styles, comments)
or to neither.

Then the host decides.  The token streams of a host's pages, without their
articles, are concatenated; intervals of the suffix array over them whose
suffixes share ``min_tokens`` tokens or more and come from ``min_pages``
distinct pages are boilerplate, and so are all tokens that they cover.  Of an
article, the host's repeats are looked up block by block: a block that
``notice_share`` of all pages of the host have in their articles is a notice,
unless such blocks are most of the article, which then is a copy of others.
Articles may share passages, so nothing less makes a block go.

What is left of the article (or else of the main element, or else the unique
runs of undecided blocks) is the text.

Hosts with many pages are dealt to groups of about ``group_pages`` by the place
of the row, so no task ever holds a host.  For these hosts the distinct pages
of each run of ``min_tokens`` tokens and of each block of an article are
counted over all groups by hash, which marks the same tokens: a run that
repeats is made of such runs.  Null pages are empty, as are those without any
text; urls without a host form one host; an empty table gives an empty result.
Repeated rows are distinct pages; extra columns are ignored.  A page is cut
into tags by searches that only go forward, so its cost follows its length,
however malformed it is.
"""

from __future__ import annotations

import html as entities
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridpulse.llm.repetition import common_prefixes, dense, suffix_order
from gridpulse.llm.text import gram_hashes, numbered, small_batches, table


@dataclass(frozen=True)
class Extraction:
    min_tokens: int = 6  # shortest repeated substring that counts
    min_pages: int = 3  # on so many distinct pages
    group_pages: int = 256
    notice_share: float = 0.5  # of the host's pages that have a block of an article, if it is a notice
    notice_pages: int = 5  # and so many of them at least
    max_link_share: float = 0.6  # of the characters of an undecided block


#: Elements whose text is never shown, or never part of a text.
SILENT = frozenset("script style noscript template svg math head title iframe object canvas audio video select option textarea button input datalist".split())
FURNITURE = frozenset("nav footer aside form menu dialog".split())
BLOCKS = frozenset("address article aside blockquote body br center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
#: Words in class or id that mark furniture, headers aside.
MARKS = frozenset(
    "ad ads adv advert adverts advertisement advertisements advertising banner breadcrumb breadcrumbs comment comments consent cookie cookies copyright disclaimer discussion disqus footer gdpr login menu modal nav navbar navigation newsletter notice notices notification pager pagination popup promo promotion recommendations recommended related replies reply respond search share sharing sidebar signin signup skip social sponsor sponsored sponsors subscribe subscription toolbar widget widgets".split()
)
ROLES = {"navigation": -1, "banner": -1, "contentinfo": -1, "complementary": -1, "search": -1, "dialog": -1, "alertdialog": -1, "alert": -1, "menu": -1, "menubar": -1, "toolbar": -1, "form": -1, "main": 1, "article": 2}
ARTICLE_MARKS = frozenset(("article-body", "articlebody", "article-content", "post-content", "entry-content", "post-body", "story-body", "main-content", "maincontent"))

#: Elements whose content is no markup, and how it ends.
RAW = {n: re.compile(rf"</{n}\b[^>]*(?:>|\Z)", re.I) for n in "script style textarea title noscript template svg iframe".split()}
NAME = re.compile(r"[a-zA-Z][^\s/>]*")
UNQUOTED = re.compile(r"[^>\"']*")
ATTRIBUTE = re.compile(r"([a-zA-Z_:][-\w:.]*)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")

#: What a block is: never shown, furniture, undecided, part of the main element, or of an article; headers are told apart while open.
UNSEEN, DROP, PLAIN, MAIN, ARTICLE, HEADER = -2, -1, 0, 1, 2, 3


#: Elements of prose, in which only a whole name of a class marks furniture, not a part of one.
PROSE = frozenset("p h1 h2 h3 h4 h5 h6 pre blockquote li td span a b i em strong mark code q cite".split())


def markup(page: str) -> Iterator[tuple[str, str, str]]:
    """Texts, and starts and ends of elements, of a page: what it is, the text or the element's name, and the rest of the tag."""
    at, size, open_quote = 0, len(page), {'"': True, "'": True}
    while at < size:
        tag = page.find("<", at)
        if tag < 0:
            yield "text", page[at:], ""
            return
        if tag > at:
            yield "text", page[at:tag], ""
        if page.startswith("<!--", tag):
            end = page.find("-->", tag + 4)
            at = size if end < 0 else end + 3
            continue
        if page.startswith(("<!", "<?"), tag):
            end = page.find(">", tag)
            at = size if end < 0 else end + 1
            continue
        closing = page.startswith("/", tag + 1)
        name = NAME.match(page, tag + 1 + closing)
        if not name:
            yield "text", "<", ""
            at = tag + 1
            continue
        here = name.end()
        if page.startswith(">", here):  # most tags are nothing but a name
            parts, at = (), here + 1
        else:
            parts = []
        while not at > here:
            stop = UNQUOTED.match(page, here).end()
            parts.append(page[here:stop])
            if stop >= size or page[stop] == ">":
                at = stop + 1
                break
            quote, here = page[stop], stop + 1
            end = -1
            if open_quote[quote] and parts[-1].rstrip().endswith("="):  # elsewhere a quote is a letter like others
                end = page.find(quote, here)
                open_quote[quote] = end >= 0  # if there is none, there is none further on either
            if end >= 0:
                parts.append(page[stop : end + 1])
                here = end + 1
        found, rest = name[0].lower(), "".join(parts)
        if not closing and found in RAW and not (found == "svg" and rest.endswith("/")):
            end = RAW[found].search(page, at)
            at = end.end() if end else size
            continue
        yield "end" if closing else "start", found, rest


def kind_of(name: str, rest: str) -> int:
    if name in SILENT:
        return UNSEEN
    if name in FURNITURE:
        return DROP
    kind = {"article": ARTICLE, "main": MAIN, "header": HEADER}.get(name, PLAIN)
    if rest and not rest.isspace():
        found = {k.lower(): entities.unescape(a or b or c) for k, a, b, c in ATTRIBUTE.findall(rest)}
        if "hidden" in found or found.get("aria-hidden", "").lower() == "true" or re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", found.get("style", ""), re.I):
            return UNSEEN
        role = ROLES.get(found.get("role", "").lower().strip())
        if role:
            return role
        if name in ("body", "html"):
            return kind
        names = re.sub(r"([a-z])([A-Z])", r"\1-\2", f"{found.get('class', '')} {found.get('id', '')}").lower()
        marks = set(names.split()) if name in PROSE else set(re.split(r"[^a-z0-9]+", names))
        if marks & MARKS and kind not in (ARTICLE, MAIN):
            return DROP
        if kind == PLAIN and ("header" in marks or "masthead" in marks):
            return HEADER
        if kind == PLAIN and set(names.split()) & ARTICLE_MARKS:
            return ARTICLE
        if found.get("itemprop", "").lower() == "articlebody":
            return ARTICLE
    return kind


def blocks(page: str | None) -> list[tuple[int, str, float]]:
    """Kind, text and share of linked characters of each block with text."""
    out, held, linked = [], [], 0
    stack = []  # name and outer state of each open element
    inline = [Counter()]  # open inline elements since each open block
    opened = Counter()  # open blocks by name
    state = (PLAIN, False)  # kind of what is open, and whether a link is

    def flush() -> None:
        nonlocal linked
        if held:
            text = " ".join(entities.unescape("".join(held)).split())
            if text:
                out.append((DROP if state[0] > HEADER else state[0], text, linked / sum(map(len, held))))
            held.clear()
            linked = 0

    for what, name, rest in markup(page or ""):
        if what == "text":
            if state[0] != UNSEEN:
                held.append(name)
                linked += len(name) * state[1]
            continue
        if name in BLOCKS:
            if name != "br":
                flush()
            elif held:
                held.append("\n")
        if what == "end":
            # the end of an inline element ends no block, so it has to be open inside of the innermost one
            known = opened[name] if name in BLOCKS else inline[-1][name]
            while known and stack:
                top, outer = stack.pop()
                if top in BLOCKS:
                    opened[top] -= 1
                    inline.pop()
                else:
                    inline[-1][top] -= 1
                if top == name:
                    if outer[0] != state[0]:
                        flush()
                    state = outer
                    break
        elif name not in VOID and not rest.endswith("/"):
            now = combined(state[0], kind_of(name, rest), name)
            if now != state[0]:
                flush()
            stack.append((name, state))
            if name in BLOCKS:
                opened[name] += 1
                inline.append(Counter())
            else:
                inline[-1][name] += 1
            state = (now, state[1] or name == "a")
    flush()
    return out


def combined(outer: int, own: int, name: str) -> int:
    """Kind of an element inside another; of a header only headings count, and only in an article."""
    if outer < PLAIN or own < PLAIN:
        return min(outer, own)
    if outer > HEADER:
        return outer - HEADER if name in HEADINGS else outer
    if own == HEADER:
        return HEADER + outer if outer in (MAIN, ARTICLE) else DROP
    return max(outer, own)


def article(found: list[tuple[int, str, float]]) -> list[str]:
    """The blocks of the article, else of the main element, else none."""
    for kind in (ARTICLE, MAIN):
        own = [t for k, t, _ in found if k == kind]
        if own:
            return own
    return []


def repeated_tokens(streams: list[np.ndarray], least: int, pages: int) -> list[np.ndarray]:
    """For each page's token stream, which tokens lie in a substring of ``least`` tokens or more that ``pages`` distinct pages have.

    One suffix array over all streams; an interval of it is a stretch of
    suffixes whose neighbours share ``least`` tokens or more.  Suffixes whose
    first ``least`` tokens occur once are no part of any, so they are left out.
    """
    sizes = np.array([len(s) for s in streams], np.int64)
    codes = np.concatenate([*streams, np.zeros(0, np.int64)]).astype(np.int64)
    page = np.repeat(np.arange(len(streams)), sizes)
    end = np.repeat(np.cumsum(sizes), sizes)
    marked = np.zeros(len(codes) + 1, np.int64)
    at = np.flatnonzero(np.arange(len(codes)) + least <= end)
    if len(at):
        key = codes[at]
        for k in range(1, least):
            key = dense(key, codes[at + k])
        at = at[np.bincount(key)[key] > 1]
    if len(at):
        near = np.zeros(len(codes) + 1, np.int64)
        near[at] += 1
        np.add.at(near, at + least, -1)
        live = np.flatnonzero(np.cumsum(near)[:-1] > 0)
        order, levels = suffix_order(codes, live, end, int(sizes.max()))
        order = order[np.isin(order, at, assume_unique=True)]
        interval = np.concatenate(([0], np.cumsum(common_prefixes(levels, live, len(codes), order) < least)))
        both = np.unique(interval * len(streams) + page[order]) // len(streams)
        wide = np.bincount(both, minlength=int(interval[-1]) + 1) >= pages
        start = order[wide[interval]]
        np.add.at(marked, start, 1)
        np.add.at(marked, start + least, -1)
    covered = np.cumsum(marked)[:-1] > 0
    cuts = np.cumsum(sizes)[:-1]
    return np.split(covered, cuts) if len(streams) else []


def unique_runs(texts: list[str], shares: list[float], covered: np.ndarray, how: Extraction) -> list[str]:
    """What is left of undecided blocks without their boilerplate; a negative share marks furniture.

    Repeats may run over several blocks.  A block loses the stretches of
    ``min_tokens`` or more that lie in it, or all if nothing of it is its own.
    """
    out, at = [], 0
    for text, share in zip(texts, shares):
        words = text.split()
        here = covered[at : at + len(words)]
        at += len(words)
        if not 0 <= share <= how.max_link_share or here.all():
            continue
        edges = np.flatnonzero(np.diff(np.concatenate(([0], here.astype(np.int8), [0]))))
        gone = np.zeros(len(words), bool)
        for a, b in zip(edges[::2], edges[1::2]):
            gone[a:b] = b - a >= how.min_tokens
        out.append(" ".join(w for w, g in zip(words, gone) if not g))
    return out


def without_notices(article: list[str], notice: np.ndarray) -> str:
    """The blocks of an article that are no notices; all, if notices are half of it or more."""
    size = np.array([len(t.split()) for t in article])
    return " ".join(t for t, n in zip(article, notice) if not n) if 2 * size[notice].sum() < size.sum() else " ".join(article)


PARSED = "row long, page_id long, url string, host string, article array<string>, outside array<string>, shares array<double>"


def parsed(pages: DataFrame) -> DataFrame:
    """A number for the row, the article's blocks, the blocks outside of it, and their shares of links, -1 for furniture."""
    small_batches(pages.sparkSession)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        row = TaskContext.get().partitionId() << 33
        for batch in batches:
            for k in range(0, batch.num_rows, 64):
                piece = batch.slice(k, 64)
                found = [blocks(h) for h in piece.column("html").to_pylist()]
                outside = [[(t, -1.0 if kind == DROP else s) for kind, t, s in b if kind in (DROP, PLAIN)] for b in found]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(np.arange(row, row + piece.num_rows)),
                        *(piece.column(c) for c in ("page_id", "url", "host")),
                        pa.array([article(b) for b in found], pa.list_(pa.string())),
                        pa.array([[t for t, _ in r] for r in outside], pa.list_(pa.string())),
                        pa.array([[s for _, s in r] for r in outside], pa.list_(pa.float64())),
                    ],
                    ["row", "page_id", "url", "host", "article", "outside", "shares"],
                )
                row += piece.num_rows

    return pages.select(F.col("page_id").cast("long").alias("page_id"), "url", host_of("url").alias("host"), "html").mapInArrow(scan, PARSED)


def host_of(url: str):
    return F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1))


def digests(texts: list[str]) -> np.ndarray:
    """A stable 64-bit hash of each of a few strings."""
    return np.frombuffer(b"".join(blake2b(t.encode("utf-8", "surrogatepass"), digest_size=8).digest() for t in texts), np.uint64)


def stream_grams(outside, least: int) -> tuple[np.ndarray, int]:
    """Hashes of each ``least`` tokens of a page's token stream, and the number of its tokens."""
    tokens = [w for t in outside for w in t.split()]
    return gram_hashes(digests(tokens), least).view(np.int64), len(tokens)


def covered_by(marked: np.ndarray, n: int, least: int) -> np.ndarray:
    """Which of n tokens lie in a marked stretch of ``least`` tokens."""
    edges = np.zeros(n + 1, np.int64)
    at = np.flatnonzero(marked)
    edges[at] += 1
    np.add.at(edges, at + least, -1)
    return np.cumsum(edges)[:-1] > 0


def block_hashes(article) -> np.ndarray:
    """A hash of each block of an article."""
    return digests(list(article)).view(np.int64)


#: Of what is counted by hash, the lowest bit tells blocks from runs of tokens.
BLOCK = np.int64(1)


def counted_keys(outside, article, least: int) -> np.ndarray:
    """The distinct runs of tokens outside of a page's article and the distinct blocks in it."""
    return np.unique(np.concatenate((stream_grams(outside, least)[0] & ~BLOCK, block_hashes(article) | BLOCK)))


def notice_least(pages, how: Extraction):
    """On how many of a host's pages a block of an article is a notice."""
    return np.maximum(how.notice_pages, np.ceil(how.notice_share * pages))


#: Runs of tokens that a task holds before it adds their pages up.
HELD_GRAMS = 1_000_000


def host_repeats(rows: DataFrame, hosts: DataFrame, few: bool, how: Extraction) -> DataFrame:
    """``host, part, gram``: of each group the runs of tokens, and the blocks of articles, that enough pages of the whole host have."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number: dict[tuple[str, int], int] = {}
        held, size = [], 0

        def added() -> pa.RecordBatch:
            own, gram = (np.concatenate(x) for x in zip(*held))
            order = np.lexsort((gram, own))
            own, gram = own[order], gram[order]
            first = np.flatnonzero(np.concatenate(([True], (np.diff(own) != 0) | (np.diff(gram) != 0))))
            groups = list(number)
            n = np.diff(np.append(first, len(own)))
            where = pa.array(own[first])
            return pa.RecordBatch.from_arrays(
                [pa.array([h for h, _ in groups], pa.string()).take(where), pa.array([p for _, p in groups], pa.int64()).take(where), pa.array(gram[first]), pa.array(n)], ["host", "part", "gram", "n"]
            )

        for batch in batches:
            for host, part, outside, own in zip(*(batch.column(c).to_pylist() for c in ("host", "part", "outside", "article"))):
                gram = counted_keys(outside, own, how.min_tokens)
                if len(gram):
                    held.append((np.full(len(gram), number.setdefault((host, part), len(number))), gram))
                    size += len(gram)
                if size >= HELD_GRAMS:
                    yield added()
                    number, held, size = {}, [], 0
        if held:
            yield added()

    counted = rows.select("host", "part", "outside", "article").mapInArrow(scan, "host string, part long, gram long, n long")
    whole = counted.withColumn("n", F.sum("n").over(Window.partitionBy("host", "gram"))).where(F.col("n") >= min(how.min_pages, how.notice_pages))
    sizes = whole.join(F.broadcast(hosts) if few else hosts, "host")
    least = F.when(F.col("gram").bitwiseAND(1) == 0, F.lit(how.min_pages)).otherwise(F.greatest(F.lit(how.notice_pages), F.ceil(F.lit(how.notice_share) * F.col("pages"))))
    return sizes.where(F.col("n") >= least).select("host", "part", "gram").distinct()


#: Broadcast at most so many large hosts; more are joined by a shuffle.
MAX_BROADCAST_HOSTS = 200_000


def extract(pages: DataFrame, how: Extraction = Extraction()) -> DataFrame:
    """``page_id, url, text, n_repeated`` of each row of ``pages``; the last counts boilerplate tokens outside of the article."""
    pages, own = numbered(pages, "page_id", "url", "html")
    pages = pages.select(*[F.col(c).alias(n) for c, n in zip(own, ("page_id", "url", "html"))])
    hosts = pages.groupBy(host_of("url").alias("host")).agg(F.count("*").alias("pages")).where(F.col("pages") > how.group_pages)
    hosts = hosts.select("host", "pages", F.ceil(F.col("pages") / how.group_pages).cast("long").alias("groups"))
    few = hosts.count() <= MAX_BROADCAST_HOSTS
    rows = parsed(pages).join(F.broadcast(hosts) if few else hosts, "host", "left")
    rows = rows.withColumn("part", F.pmod(F.xxhash64("row"), F.coalesce("groups", F.lit(1))))
    everywhere = host_repeats(rows.where("groups is not null"), hosts.select("host", "pages"), few, how)

    def group(pdf, grams):
        if pdf["groups"].notna().any():
            known = grams["gram"].to_numpy(np.int64)
            covered = [covered_by(np.isin(g & ~BLOCK, known), n, how.min_tokens) for g, n in (stream_grams(o, how.min_tokens) for o in pdf["outside"])]
        else:
            number: dict[str, int] = {}
            streams = [np.array([number.setdefault(w, len(number)) for t in outside for w in t.split()], np.int64) for outside in pdf["outside"]]
            covered = repeated_tokens(streams, how.min_tokens, how.min_pages)
            seen = [np.unique(block_hashes(a) | BLOCK) for a in pdf["article"]]
            keys, n = np.unique(np.concatenate([*seen, np.zeros(0, np.int64)]), return_counts=True)
            known = keys[n >= notice_least(len(pdf), how)]
        notice = [np.isin(block_hashes(a) | BLOCK, known) for a in pdf["article"]]
        text = [without_notices(list(a), n) if len(a) else " ".join(unique_runs(list(o), list(s), c, how)) for a, n, o, s, c in zip(pdf["article"], notice, pdf["outside"], pdf["shares"], covered)]
        return pdf[["page_id", "url"]].assign(text=text, n_repeated=np.array([int(c.sum()) for c in covered], np.int64))

    return rows.groupBy("host", "part").cogroup(everywhere.groupBy("host", "part")).applyInPandas(group, "page_id long, url string, text string, n_repeated long")


def query(spark, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages")).select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"), "n_repeated")
