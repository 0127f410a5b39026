"""HTML extraction by deduction of each host's template.

Pages of a host come from one template. Its tokens are markup, told apart by the
structural path it stands on, and blocks, the words between two block tags with
the path they stand on. A token's occurrence vector says how often each page of the
host has it. Markup tokens with equal vectors form an equivalence class. A class is
valid when at least two tokens share it and it covers at least half of the host's
pages; classes nest by the paths of their tokens: the class that holds the longest
proper beginning of a path is the parent. A block found on more than half of a
host's pages, ``LEAST_PAGES`` different ones at least, is the template's own text.
What stands between the template's tokens are slots.

The template's main slot is that of the article (or main) token in a class found
once a page, else of the innermost container that holds all blocks that are
neither boilerplate nor the template's. A page's text is what stands in that slot,
without the template's blocks and without the slots of boilerplate tokens: kinds of
elements, roles, and class names made of nothing but such words. Those lists alone
decide for hosts without a template (one page, say).

Occurrence vectors are never gathered: a page adds a random number of its id,
times its count, to the token's sum, and equal sums mean equal vectors but for a
chance of about 2**-60. Exact copies of a page count as one page when blocks are
counted. Sums, page counts and slot sizes are combined before the shuffle, hot hosts
are split where templates are joined, so a host with any share of the pages costs no
more than another. Templates are broadcast where they are counted to be small.

A path is named by a chained hash and its depth, and the scanner passes every page
once, so time and memory are linear in a page's length, however deep it nests
and whatever it leaves unclosed. Pages without a url belong to one nameless host.
Null html counts as empty and gives an empty text, as does a page without text in
its main slot. Repeated rows repeat.
"""

from __future__ import annotations

import html as entities
import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from frontier.llm.common import cut
from frontier.operators.joins import spread_join

#: Template entries, and repeated pages, up to which they are broadcast.
BROADCAST_ENTRIES = 1_000_000
COVERAGE = 0.5
LEAST_PAGES = 4

NAME = re.compile(r"(/?)([a-zA-Z][a-zA-Z0-9:-]*)")
STOP = re.compile(r"[>\"']")
# Kinds of elements.
RAW = frozenset("script style textarea title noscript iframe template xmp noembed noframes".split())
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
STRUCTURE = frozenset("html body nav header footer aside main article section div form ul ol table menu dialog figure details fieldset".split())
BOILERPLATE = frozenset("nav footer aside form menu dialog button select option label fieldset svg canvas object audio video head".split())
BLOCKS = frozenset("address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html legend li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
MARKERS = frozenset("ad ads advert adverts advertisement banner cookie cookies consent notice notices sidebar side menu nav navbar navigation breadcrumb breadcrumbs footer header masthead comment comments reply replies respond disqus promo promotion sponsor sponsored share sharing social related newsletter subscribe signup popup modal overlay widget toolbar login search skip".split())
ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog menu menubar".split())
NEUTRAL = frozenset("area bar block bottom box buttons col column container content count global group holder icon inner item items left links list lower main mobile outer page panel posts right row section site slot small space text thread top unit upper widget wrap wrapper zone".split())
ATTRIBUTE = re.compile(r"""(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
PARTS = re.compile(r"[^a-z]+")




def _tag_end(page: str, at: int, quotes: bool) -> int:
    """Where the tag's ``>`` stands; -1 without one. Quoted ones don't count."""
    while quotes and (m := STOP.search(page, at)):
        if m[0] == ">":
            return m.start()
        at = page.find(m[0], m.end()) + 1
        if not at:
            return -1
    return -1 if quotes else page.find(">", at)


def walk(page: str) -> Iterator[tuple[str, str, object]]:
    """("open", tag, attributes), ("close", tag, None) and ("text", "", text);
    comments, declarations and the content of raw elements give nothing. After a
    tag whose quotes never end, quotes don't count; a ``<`` after which no tag ends
    is text."""
    at, n, begun, quotes = 0, len(page), 0, True
    while at < n:
        start = page.find("<", at)
        if start < 0:
            break
        if page.startswith("<!--", start):
            end = page.find("-->", start + 4)
            after, found = (n if end < 0 else end + 3), ()
        elif m := NAME.match(page, start + 1):
            end = _tag_end(page, m.end(), quotes)
            if end < 0 and quotes:
                quotes = False
                end = _tag_end(page, m.end(), quotes)
            if end < 0:
                break
            tag, after = m[2].lower(), end + 1
            found = [("close", tag, None)] if m[1] else [("open", tag, page[m.end() : end])]
            if not m[1] and tag in RAW and page[end - 1] != "/":
                close = re.compile(rf"</{tag}\s*>", re.I).search(page, after)
                after = n if close is None else close.end()
                found.append(("close", tag, None))
        elif page[start + 1 : start + 2] in ("!", "?", "/") and (end := page.find(">", start)) >= 0:
            after, found = end + 1, ()
        else:
            at = start + 1
            continue
        if start > begun:
            yield "text", "", page[begun:start]
        yield from found
        at = begun = after
    if begun < n:
        yield "text", "", page[begun:]


def marked_name(name: str) -> bool:
    """Whether a class or id names boilerplate: a word for it, and no other word
    than such and neutral ones."""
    words = [w for w in PARTS.split(name) if w]
    return not MARKERS.isdisjoint(words) and all(w in MARKERS or w in NEUTRAL for w in words)


def marks(attributes: str) -> tuple[str, bool]:
    """A short name from class, id and role, and whether they mark boilerplate."""
    names, bad = [], False
    for kind, a, b, c in ATTRIBUTE.findall(attributes) if attributes else ():
        value = (a or b or c).lower()
        bad = bad or (not ROLES.isdisjoint(value.split()) if kind.lower() == "role" else any(map(marked_name, value.split())))
        names += [w for w in PARTS.split(value) if w]
    return ".".join(dict.fromkeys(names)), bad


def _named(*parts: object) -> int:
    from xxhash import xxh64_intdigest

    return xxh64_intdigest("/".join(map(str, parts)).encode("utf-8", "surrogatepass")) - (1 << 63)


ROOT = 0


def path_id(*steps: str) -> int:
    """The token of nested elements, each a tag or tag.name, outermost first."""
    at = ROOT
    for step in steps:
        at = _named(at, step)
    return at


@dataclass
class Page:
    """A page's tokens in order, (kind, tag, token, in boilerplate, text), and what
    each opening token is: (parent, tag, depth)."""

    events: list[tuple[str, str, int, bool, str]] = field(default_factory=list)
    about: dict[int, tuple[int, str, int]] = field(default_factory=dict)

    def within(self, token: int) -> set[int]:
        """The tokens below one, itself included; parents come first in ``about``."""
        inside = {token}
        for node, (parent, _, _) in self.about.items():
            if parent in inside:
                inside.add(node)
        return inside

    def blocks(self) -> Iterator[tuple[int, str]]:
        """(path of the first text, text) of blocks outside of boilerplate."""
        parts: list[str] = []
        at = ROOT
        for kind, tag, token, bad, text in [*self.events, ("close", "html", ROOT, False, "")]:
            if kind == "text":
                if not bad:
                    at = at if parts else token
                    parts.append(text)
            elif tag in BLOCKS:
                if block := " ".join(entities.unescape("".join(parts)).split()):
                    yield at, block
                parts.clear()
            elif tag == "br":
                parts.append(" ")


def parse(text: str) -> Page:
    page = Page()
    stack: list[tuple[str, int, bool, bool, int]] = []  # tag, token, boilerplate, in an article, depth
    open_tags: Counter = Counter()
    for kind, tag, value in walk(text):
        _, path, bad, article, depth = stack[-1] if stack else ("", ROOT, False, False, 0)
        if kind == "text":
            page.events.append((kind, tag, path, bad, value))
        elif kind == "open":
            name, marked = marks(value)
            bad = bad or tag in RAW or tag in BOILERPLATE or marked and tag not in ("html", "body", "article", "main") or tag == "header" and not article
            token = _named(path, f"{tag}.{name}" if name else tag)
            page.events.append((kind, tag, token, bad, ""))
            page.about[token] = (path, tag, depth + 1)
            if tag in STRUCTURE or tag in BOILERPLATE and tag not in VOID:
                stack.append((tag, token, bad, article or tag in ("article", "main"), depth + 1))
                open_tags[tag] += 1
        elif open_tags[tag]:
            while True:
                own, token, bad, _, _ = stack.pop()
                open_tags[own] -= 1
                if own == tag:
                    break
            page.events.append((kind, tag, _named(token, "."), bad, ""))
        else:
            page.events.append((kind, tag, _named(path, tag, "."), bad, ""))
    return page


def block_token(path: int, text: str) -> int:
    return _named(path, "block", text)


def subtree_sums(page: Page, own: dict[int, int]) -> dict[int, int]:
    """Each opening token's sum with that of everything below it."""
    total = defaultdict(int, own)
    for node, (parent, _, _) in sorted(page.about.items(), key=lambda x: -x[1][2]):
        if total[node]:
            total[parent] += total[node]
    return total


def page_counts(page: Page) -> dict[int, list]:
    """Token to [count, characters of clean text in its slot, parent, tag, depth];
    boilerplate tokens keep no characters."""
    count = Counter(token for kind, _, token, _, _ in page.events if kind != "text")
    own: dict[int, int] = defaultdict(int)
    for kind, _, token, bad, text in page.events:
        if kind == "text" and not bad and not text.isspace():
            own[token] += len(text)
    chars = subtree_sums(page, own)
    return {t: [n, chars.get(t, 0), *page.about.get(t, (ROOT, "", 0))] for t, n in count.items()}


def text_of(html: str | None, main: int | None = None, fixed: frozenset[int] | set[int] = frozenset()) -> str:
    """The text of the main slot: ``main`` where the page has it, else that of
    an article or main element, else all that is not boilerplate; without the
    template's blocks ``fixed``."""
    if not html:
        return ""
    page = parse(html)
    opened = [(token, tag) for kind, tag, token, bad, _ in page.events if kind == "open" and not bad]
    if main is None or all(token != main for token, _ in opened):
        main = next((token for token, tag in opened if tag in ("article", "main")), None)
    inside = None if main is None else page.within(main)
    return "\n\n".join(text for at, text in page.blocks() if (inside is None or at in inside) and not (fixed and block_token(at, text) in fixed))


def host(url: F.Column) -> F.Column:
    return F.lower(F.coalesce(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", 1), F.lit("")))


def with_weights(pages: DataFrame) -> DataFrame:
    """(host, html, random, weight): a page counts as one part of its exact copies
    on the host."""
    rows = pages.select(host(F.col("url")).alias("host"), "html", F.xxhash64("page_id", "url", "html").bitwiseAND((1 << 60) - 1).alias("random"))
    rows = rows.withColumn("copy_of", F.xxhash64("host", "html"))
    copies = cut(rows.groupBy("copy_of").agg(F.count("*").alias("copies")).where("copies > 1"))
    copies = F.broadcast(copies) if copies.count() <= BROADCAST_ENTRIES else copies
    return rows.join(copies, "copy_of", "left").select("host", "html", "random", (1 / F.coalesce("copies", F.lit(1))).alias("weight"))


#: kind 0 markup; 1 blocks, with nothing but a weight.
OCCURRENCES = "host string, kind int, token long, pages long, total long, vector decimal(30,0), chars long, parent long, tag string, depth int, weight double"


def occurrences(rows: DataFrame) -> DataFrame:
    """Sums over a host's pages (host, html, random, weight), a task at a time."""
    schema = StructType.fromDDL(OCCURRENCES)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from decimal import Decimal

        arrow = to_arrow_schema(schema)
        for batch in batches:
            sums: dict[tuple[str, int], list] = {}
            blocks: dict[tuple[str, int], float] = defaultdict(float)
            for own, html, random, weight in zip(*(c.to_pylist() for c in batch.columns)):
                page = parse(html or "")
                for token, (count, chars, *about) in page_counts(page).items():
                    s = sums.setdefault((own, token), [0, 0, 0, 0, *about])
                    for i, more in enumerate((1, count, count * random, chars)):
                        s[i] += more
                for token in {block_token(*block) for block in page.blocks()}:
                    blocks[own, token] += weight
            if sums:
                values = [list(x) for x in zip(*sums.values())]
                values[2] = [Decimal(v) for v in values[2]]
                columns = [[k[0] for k in sums], [0] * len(sums), [k[1] for k in sums], *values, [0.0] * len(sums)]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, arrow.types)], schema=arrow)
            if blocks:
                n = len(blocks)
                have = {"host": [k[0] for k in blocks], "kind": [1] * n, "token": [k[1] for k in blocks], "weight": list(blocks.values())}
                yield pa.RecordBatch.from_arrays([pa.array(have[f.name], f.type) if f.name in have else pa.nulls(n, f.type) for f in arrow], schema=arrow)

    return rows.select("host", "html", "random", "weight").mapInArrow(work, schema)


def markup(found: DataFrame) -> DataFrame:
    """One row per host and markup token."""
    sums = [F.sum(c).alias(c) for c in ("pages", "total", "vector", "chars")]
    return found.where("kind = 0").groupBy("host", "token").agg(*sums, *(F.max(c).alias(c) for c in ("parent", "tag", "depth")))


def classes(found: DataFrame) -> DataFrame:
    """Valid equivalence classes of markup: (host, vector, tokens, pages, once)."""
    size = found.groupBy("host").agg(F.max("pages").alias("host_pages"))
    known = spread_join(found.where("pages >= 2"), size, "host").where(F.col("pages") >= COVERAGE * F.col("host_pages"))
    return (
        known.groupBy("host", "vector")
        .agg(
            F.sort_array(F.collect_list(F.struct("token", "chars", "parent", "tag", "depth"))).alias("tokens"),
            F.max("pages").alias("pages"), (F.max("total") == F.max("pages")).alias("once"),
        )
        .where(F.size("tokens") >= 2)
    )


def template_blocks(found: DataFrame, rows: DataFrame) -> DataFrame:
    """(host, fixed): the blocks on more than half of a host's different pages."""
    size = rows.groupBy("host").agg(F.sum("weight").alias("host_weight")).where(F.col("host_weight") > LEAST_PAGES - 0.5)
    blocks = found.where("kind = 1").groupBy("host", "token").agg(F.sum("weight").alias("weight")).where(F.col("weight") > COVERAGE * (LEAST_PAGES - 0.5))
    often = spread_join(cut(blocks), size, "host").where(F.col("weight") > COVERAGE * F.col("host_weight") + 1e-6)
    return often.groupBy("host").agg(F.sort_array(F.collect_list("token")).alias("fixed"))


def nested(found: list[dict]) -> list[tuple[int, int]]:
    """(class, parent class) by place in the list; -1 for an outermost class."""
    of_token = {t["token"]: i for i, c in enumerate(found) for t in c["tokens"]}
    above = {t["token"]: t["parent"] for c in found for t in c["tokens"]}
    out = []
    for i, c in enumerate(found):
        at, parent, seen = min(c["tokens"], key=lambda t: t["depth"])["token"], -1, set()
        while at in above and at not in seen and parent < 0:
            seen.add(at)
            at = above[at]
            if of_token.get(at, i) != i:
                parent = of_token[at]
        out.append((i, parent))
    return out


def slots(found: list[dict]) -> list[tuple[int, int, int, int, int]]:
    """Possible main slots: (2 article, 1 main, 0 others; characters, depth of the
    class, depth of the token, token)."""
    parents, candidates = dict(nested(found)), []
    for i, c in enumerate(found):
        if not c["once"]:
            continue
        depth, at = 0, i
        while parents[at] >= 0 and depth < len(found):
            at, depth = parents[at], depth + 1
        for t in c["tokens"]:
            if t["tag"] in STRUCTURE and t["tag"] not in BOILERPLATE and t["chars"]:
                kind = 2 if t["tag"] == "article" else 1 if t["tag"] == "main" else 0
                candidates.append((kind, t["chars"], depth, t["depth"], t["token"]))
    return candidates


def main_slot(found: list[dict], fresh: dict[int, tuple[int, int]] | None = None) -> int | None:
    """The opening token of the template's main slot; None without one. ``fresh``
    has (fresh, all) characters below tokens, and below ``ROOT``; it is needed where
    no article or main is."""
    candidates = slots(found)
    kind = max((c[0] for c in candidates), default=0)
    if kind:
        most = max(c[1] for c in candidates if c[0] == kind)
        return max(c[2:] for c in candidates if c[0] == kind and c[1] == most)[-1]
    if not fresh or ROOT not in fresh:
        return None
    which = 0 if fresh[ROOT][0] else 1
    whole = [c[2:] for c in candidates if fresh.get(c[4], (0, 0))[which] == fresh[ROOT][which]]
    return max(whole)[-1] if whole else None


def fresh_text(rows: DataFrame) -> DataFrame:
    """(host, fresh): characters below the candidates of hosts without article
    or main, over rows (host, html, candidates, fixed)."""
    schema = StructType.fromDDL("host string, token long, fresh long, chars long")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        arrow = to_arrow_schema(schema)
        for batch in batches:
            sums: dict[tuple[str, int], list[int]] = defaultdict(lambda: [0, 0])
            for own, html, candidates, fixed in zip(*(c.to_pylist() for c in batch.columns)):
                page, fixed = parse(html or ""), set(fixed or ())
                new: dict[int, int] = defaultdict(int)
                every: dict[int, int] = defaultdict(int)
                for at, text in page.blocks():
                    every[at] += len(text)
                    new[at] += 0 if block_token(at, text) in fixed else len(text)
                parts = [subtree_sums(page, x) for x in (new, every)]
                for token in (ROOT, *candidates):
                    for i in (0, 1):
                        sums[own, token][i] += parts[i].get(token, 0)
            if sums:
                columns = [*zip(*sums), *zip(*sums.values())]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, arrow.types)], schema=arrow)

    got = rows.select("host", "html", "candidates", "fixed").mapInArrow(work, schema).groupBy("host", "token").agg(F.sum("fresh").alias("fresh"), F.sum("chars").alias("chars"))
    return got.groupBy("host").agg(F.collect_list(F.struct("token", "fresh", "chars")).alias("fresh"))


def _with_hosts(rows: DataFrame, of_host: DataFrame, entries: int) -> DataFrame:
    """Rows with what is known of their host, a row each."""
    return rows.join(F.broadcast(of_host), "host") if entries <= BROADCAST_ENTRIES else spread_join(rows, of_host, "host")


def templates(rows: DataFrame) -> tuple[DataFrame, int]:
    """(host, n_classes, main, fixed), one row per host, and how many entries that
    is. ``rows`` has (host, html, random, weight)."""
    found = cut(occurrences(rows))
    grouped = cut(classes(cut(markup(found))).groupBy("host").agg(F.sort_array(F.collect_list(F.struct("vector", "tokens", "pages", "once"))).alias("classes")))
    hosts = rows.select("host").distinct()
    known = cut(hosts.join(grouped, "host", "left").join(template_blocks(found, rows), "host", "left"))

    def named(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            every = [slots(c or []) for c in batch.column(1).to_pylist()]
            tokens = [None if not own or any(s[0] for s in own) else [s[4] for s in own] for own in every]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(tokens, pa.list_(pa.int64())), batch.column(2)], names=["host", "candidates", "fixed"])

    nameless = cut(known.select("host", "classes", "fixed").mapInArrow(named, "host string, candidates array<long>, fixed array<long>").where("candidates is not null"))
    entries = nameless.agg(F.sum(F.size("candidates") + F.coalesce(F.size("fixed"), F.lit(0)))).first()[0] or 0
    if entries:
        known = known.join(fresh_text(_with_hosts(rows, nameless, entries)), "host", "left")
    else:
        known = known.withColumn("fresh", F.lit(None).cast("array<struct<token: long, fresh: long, chars: long>>"))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            every, fresh = batch.column(1).to_pylist(), batch.column(3).to_pylist()
            mains = [main_slot(c or [], {x["token"]: (x["fresh"], x["chars"]) for x in f or ()}) for c, f in zip(every, fresh)]
            counts = pa.array([len(c or ()) for c in every], pa.int32())
            yield pa.RecordBatch.from_arrays([batch.column(0), counts, pa.array(mains, pa.int64()), batch.column(2)], names=["host", "n_classes", "main", "fixed"])

    out = cut(known.select("host", "classes", "fixed", "fresh").mapInArrow(work, "host string, n_classes int, main long, fixed array<long>"))
    return out, out.agg(F.sum(1 + F.coalesce(F.greatest(F.size("fixed"), F.lit(0)), F.lit(0)))).first()[0] or 0


def extract(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars, n_classes) per row of ``pages``."""
    own = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html")
    found, entries = templates(with_weights(own))
    rows = _with_hosts(own.withColumn("host", host(F.col("url"))), found, entries).select("page_id", "url", "html", "n_classes", "main", "fixed")
    schema = StructType.fromDDL("page_id long, url string, text string, n_chars long, n_classes int")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        arrow = to_arrow_schema(schema)
        for batch in batches:
            texts = [text_of(page, main, set(fixed or ())) for page, main, fixed in zip(*(batch.column(i).to_pylist() for i in (2, 4, 5)))]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64()), batch.column(3)], schema=arrow)

    return rows.mapInArrow(work, schema)
