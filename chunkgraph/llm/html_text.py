"""Main text of web pages: a block extractor, then a suffix array of each host that drops boilerplate the mark-up does not show.

A page is cut into blocks at block-level tags. Blocks inside menus, headers, footers, sidebars, notices, adverts, forms,
scripts, styles and reader comments (by element, role, or words of class and id) are left out. Words that also name
subjects (share, related, header and the like) count only as the whole name or in a known compound, and only of
elements that hold others. If the page's ``article`` or ``main`` elements hold most of the text that is left, only
what stands in them counts; a teaser beside the body does not hide it.

The blocks that are left may still hold boilerplate of their host. The token streams of a host's distinct pages are
concatenated and their suffixes sorted; suffixes that share ``MIN_RUN`` words or more with their neighbours are the
substrings that repeat, and those which at least ``MIN_PAGES`` distinct pages and ``MIN_SHARE`` of the host's distinct
pages have are boilerplate; longer ones are chains of these. A host's distinct pages are dealt by their text into shards
of bounded size, each with an array of its own. A substring with ``MIN_SHARE`` of the host's pages has that share in one
shard at least, and what the other shards can add is bounded by their pages, so each shard names few candidates; these
are then counted in all shards of the host and decided on the sums, whatever the size of the shards. The verdicts go
back to all pages. A block that such substrings cover for ``COVER`` or more is removed; other blocks are kept whole, so
text is never cut inside a block.

Null and empty html give the empty text. Rows are treated each, repeated ones too; a null url is a host of its own.
Pages with the same text are copies, not evidence: a substring counts once per distinct page text. A very long page is
one row and one shard's part in memory. Extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import html
import re

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chunkgraph.llm._common import bounded, input_partitions, slices
from chunkgraph.storage import stored

MIN_RUN = 5
MIN_PAGES = 10
MIN_SHARE = 0.8
COVER = 0.8
#: Bytes of html of a host's pages that are counted in one shard.
SHARD_BYTES = 1 << 20
#: Pages of a shard, on average, where shards of fewer bytes would hold less.
SHARD_PAGES = 20

# Elements of HTML by what they do here.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template iframe textarea title svg math object canvas audio video select".split())
OUTSIDE = frozenset("nav footer aside form button dialog menu fieldset head".split())
BLOCK = frozenset(
    "address article blockquote body caption center dd details div dl dt figcaption figure h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main ol p pre section summary table tbody td tfoot th thead tr ul".split()
) | OUTSIDE
CLOSED_BY = {"p": BLOCK, "li": frozenset(["li"]), "dt": frozenset(["dt", "dd"]), "dd": frozenset(["dt", "dd"]), "tr": frozenset(["tr"]), "td": frozenset(["td", "th", "tr"]), "th": frozenset(["td", "th", "tr"])}
ROLES = frozenset("navigation banner contentinfo complementary search form menu menubar dialog alert alertdialog".split())
#: Elements that hold other elements; names with a second meaning count on these only.
HOLDERS = frozenset("div section ul ol dl table iframe ins center figure details span".split())
# Names that tell what is not the article, as a part of a class or id between hyphens, underscores and spaces.
UNWANTED = re.compile(
    r"(?:^|[\s_-])(?:ads?|adverts?|advertisements?|advertising|sponsored|sidebar|side-bar|cookies?|gdpr|newsletter|popup|nav|navbar|navigation|breadcrumbs?|pagination|masthead|topbar|comments|disqus|skip-link)(?:$|[\s_-])",
    re.I,
)
# Names with a second meaning: the whole name, or one of the usual compounds.
DOUBTFUL = re.compile(
    r"(?:^|\s)(?:(?:site|page|main|top|global)[_-](?:header|footer|menu|banner|notice|nav)|(?:share|sharing|social)(?:[_-](?:buttons?|links?|bar|icons?|box|tools|widget))?"
    r"|(?:related|recommended)(?:[_-](?:posts?|articles?|links?|content|stories|items?|news|reading))?|(?:user|reader|post|article)[_-](?:comments?|replies)|comment(?:[_-](?:\d+|list|form|body|section|thread|area|box))?"
    r"|replies|respond|promo(?:tion)?(?:[_-](?:box|banner|block))?|banner|consent(?:[_-]\w+)*|(?:legal|privacy|site)?[_-]?notice|subscribe(?:[_-](?:box|form|block))?|modal|overlay|menu(?:[_-]\w+)*|pager|footer|header|toolbar"
    r"|widget(?:[_-]\w+)*|login(?:[_-](?:form|box))?|signup(?:[_-](?:form|box))?|sponsor)(?:$|\s)",
    re.I,
)
SPACE = re.compile(r"\s+")
TAG = re.compile(r"<(!--|[!?]|/?[a-zA-Z])")
ATTRIBUTE = re.compile(r"""([^\s"'>/=]+)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s>]+))?""")


def unwanted(tag: str, attributes: str) -> bool:
    """Whether an element is outside the article by its name, role, class or id."""
    if tag in OUTSIDE:
        return True
    if not attributes.strip():
        return False
    held = {k.lower(): v.strip("\"'") for k, v in ATTRIBUTE.findall(attributes)}
    if held.get("role", "").lower() in ROLES or "hidden" in held or held.get("aria-hidden") == "true":
        return True
    if tag in ("article", "main", "body", "html"):
        return False
    names = f"{held.get('class', '')} {held.get('id', '')}"
    if not names.strip():
        return False
    names = html.unescape(names)
    return bool(UNWANTED.search(names)) or tag in HOLDERS and bool(DOUBTFUL.search(names))


class _Scan:
    """One pass over a page's mark-up."""

    def __init__(self, page: str):
        self.page, self.stack, self.out, self.held = page, [], [], []
        self.left_out = 0  # open elements that are outside the article
        self.inside = 0  # open article or main elements
        self.headers = 0
        self.run()

    def flush(self) -> None:
        if self.held:
            text = SPACE.sub(" ", html.unescape("".join(self.held))).strip()
            self.held = []
            if text:
                self.out.append((self.inside > 0, text))

    def text(self, start: int, end: int) -> None:
        if start < end and not self.left_out:
            self.held.append(self.page[start:end])

    def open(self, tag: str, attributes: str) -> None:
        while self.stack and tag in CLOSED_BY.get(self.stack[-1][0], ()):
            self.pop()
        if tag in BLOCK:
            self.flush()
        if tag in VOID or attributes.endswith("/"):
            if tag == "br" and not self.left_out:
                self.held.append(" ")
            return
        # a header inside the article holds its title; outside it is the site's
        bad = unwanted(tag, attributes) or tag == "header" and not self.inside
        self.stack.append((tag, bad, tag in ("article", "main")))
        self.left_out += bad
        self.inside += tag in ("article", "main")

    def pop(self) -> None:
        tag, bad, article = self.stack.pop()
        if tag in BLOCK:
            self.flush()
        self.left_out -= bad
        self.inside -= article

    def close(self, tag: str) -> None:
        if tag in BLOCK:
            self.flush()
        for k in range(len(self.stack) - 1, -1, -1):
            if self.stack[k][0] == tag:
                while len(self.stack) > k:
                    self.pop()
                return
            # a stray end tag does not close the article or what is left out around it
            if self.stack[k][2] or self.stack[k][1] and tag not in ("article", "main", "body", "html"):
                return

    def run(self) -> None:
        page, at, n = self.page, 0, len(self.page)
        while True:
            m = TAG.search(page, at)
            if not m:
                self.text(at, n)
                break
            self.text(at, m.start())
            kind = m.group(1)
            if kind == "!--":
                end = page.find("-->", m.start() + 4)
                at = n if end < 0 else end + 3
                continue
            end = self.tag_end(m.end())
            if kind in "!?" or end < 0:
                at = n if end < 0 else end + 1
                if end < 0:
                    break
                continue
            body = page[m.start() + 1 : end]
            at = end + 1
            name = re.match(r"/?([a-zA-Z][^\s/>]*)", body)
            tag = name.group(1).lower()
            if body[0] == "/":
                self.close(tag)
                continue
            if tag in RAW and not body.endswith("/"):
                close = re.compile(rf"</{re.escape(tag)}\s*>", re.I).search(page, at)
                at = close.end() if close else n
                continue
            self.open(tag, body[name.end() :])
        while self.stack:
            self.pop()
        self.flush()

    def tag_end(self, at: int) -> int:
        """The > that ends a tag, past quoted attribute values."""
        page = self.page
        end = page.find(">", at)
        quote = None
        while end >= 0 and ('"' in page[at:end] or "'" in page[at:end]):
            for c in page[at:end]:
                if quote:
                    quote = None if c == quote else quote
                elif c in "\"'":
                    quote = c
            if not quote:
                return end
            at, end = end, page.find(">", end + 1)
        return end


def blocks(page: str | None) -> list[str]:
    """Text blocks of a page, in page order."""
    found = _Scan(page).out if page else []
    own = [t for inside, t in found if inside]
    # an article element that holds less than half as much as what stands beside it is a teaser, not the article
    return own if own and 3 * sum(map(len, own)) >= sum(len(t) for _, t in found) else [t for _, t in found]


def repeated(words, starts, page, min_run: int = MIN_RUN):
    """(first place of each substring of ``min_run`` words, the number of distinct pages that have it, its number at each of ``starts``), by a suffix array."""
    import numpy as np

    from chunkgraph.llm.substrings import suffix_array

    order, common = suffix_array(np.zeros(len(starts), np.int64), words, starts, min_run, 1)
    new = common < min_run
    node = np.cumsum(new) - 1
    which = np.empty(len(order), np.int64)
    which[order] = node
    width = int(page.max()) + 1 if len(page) else 1
    often = np.bincount(np.unique(which * width + page) // width, minlength=int(new.sum()))
    return starts[order[new]], often, which


def spread_over(hot, n: int, min_run: int):
    """Mask of the ``n`` positions that the runs which start at the marked ones cover."""
    import numpy as np

    mark = np.zeros(n + 1, np.int64)
    at = np.flatnonzero(hot)
    np.add.at(mark, at, 1)
    np.add.at(mark, at + min_run, -1)
    return np.cumsum(mark[:-1]) > 0


def repeated_runs(values, page_of, min_run: int = MIN_RUN, min_pages: int = MIN_PAGES, min_share: float = MIN_SHARE):
    """Mask of the positions in substrings that enough distinct pages have."""
    import numpy as np

    n, pages = len(values), len(np.unique(page_of))
    if n < min_run or pages < min_pages:
        return np.zeros(n, bool)
    _, often, which = repeated(values.astype(np.uint64), np.arange(n - min_run + 1), page_of[: n - min_run + 1], min_run)
    return spread_over((often >= max(min_pages, min_share * pages))[which], n, min_run)


def runs_of(pages: list[list[str]], min_run: int = MIN_RUN):
    """(hash of the run at each word, whether it ends in its block, page and block of each word, words of each block, the words)."""
    import numpy as np
    import pyarrow as pa

    from chunkgraph.llm import _words

    own = list(_words.texts(pa.array([b for p in pages for b in p], pa.string())))
    lengths = np.array([len(w) for w in own], np.int64)
    block = np.repeat(np.arange(len(own)), lengths)
    page = np.repeat(np.arange(len(pages)), [len(p) for p in pages])[block]
    stream = np.concatenate(own) if own else np.zeros(0, np.uint64)
    ids = _words.runs(stream, min_run)
    return ids, block[: len(ids)] == block[len(block) - len(ids) :], page, block, lengths, stream


def boilerplate(page: list[str], hot, cover: float = COVER, min_run: int = MIN_RUN) -> list[bool]:
    """For each block whether the host's boilerplate runs ``hot`` (sorted) cover it."""
    import numpy as np

    ids, inside, _, block, lengths, _ = runs_of([page], min_run)
    if not len(ids) or not len(hot):
        return [False] * len(page)
    at = np.minimum(np.searchsorted(hot, ids), len(hot) - 1)
    covered = np.bincount(block, spread_over(inside & (hot[at] == ids), len(block), min_run), len(lengths))
    return ((lengths >= min_run) & (covered >= cover * lengths)).tolist()


def _named(pages: DataFrame) -> DataFrame:
    named = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    host = F.lower(F.regexp_extract(F.coalesce("url", F.lit("")), r"^(?:[A-Za-z][A-Za-z0-9+.-]*:)?//(?:[^/?#@]*@)?([^/?#:]*)", 1))
    return named.withColumn("host", host)


def distinct_pages(named: DataFrame, shards: DataFrame) -> DataFrame:
    """host, shards, shard, digest, blocks: pages with text, each once per task at most; equal ones are in one shard."""

    def run(batches):
        from hashlib import blake2b

        import pyarrow as pa

        seen = set()
        for batch in slices(batches):
            out = {"host": [], "shards": [], "shard": [], "digest": [], "blocks": []}
            for host, n, page in zip(*(batch.column(c).to_pylist() for c in ("host", "shards", "html")), strict=True):
                found = blocks(page)
                digest = blake2b("\0".join(found).encode("utf-8", "surrogatepass"), digest_size=16).digest()
                if found and (host, digest) not in seen:
                    seen.add((host, digest))
                    for c, v in zip(out, (host, n, int.from_bytes(digest[:8]) % n, digest, found), strict=True):
                        out[c].append(v)
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out.values(), (pa.string(), pa.int32(), pa.int32(), pa.binary(), pa.list_(pa.string())), strict=True)], list(out))

    few = shards.limit(100_001).count() <= 100_000
    dealt = named.join(F.broadcast(shards) if few else shards, F.col("host") == F.col("of"), "left")
    return dealt.select("host", F.coalesce("shards", F.lit(1)).alias("shards"), "html").mapInArrow(run, "host string, shards int, shard int, digest binary, blocks array<string>")


def _groups(batches, *columns: str):
    """((host, shard), values of ``columns``, blocks of the distinct pages) of each shard; rows come in order of shard and digest."""
    key, held, group, last = None, None, [], None
    for batch in batches:
        # a shard's values are those of its first row
        wanted = [batch.column(c) for c in columns]
        for i, (host, shard, digest, found) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("host", "shard", "digest", "blocks")), strict=True)):
            if (host, shard) != key:
                if group:
                    yield key, held, group
                key, held, group, last = (host, shard), [w[i].as_py() for w in wanted], [], None
            if digest != last:
                group.append(found)
                last = digest
    if group:
        yield key, held, group


def _shares(batches):
    """Of each shard the substrings that may be the host's, with their pages."""
    import math

    import numpy as np
    import pyarrow as pa

    for (host, _), (shards,), group in _groups(batches, "shards"):
        ids, inside, page, _, _, stream = runs_of(group)
        at, often, _ = repeated(stream, np.flatnonzero(inside), page[: len(ids)][inside])
        found = ids[at]
        rest = max(0, math.ceil(MIN_SHARE * len(group) - 1e-9) - 1)
        told = often > rest
        if shards == 1:
            told &= often >= MIN_PAGES
        # the first row, of no run, sums up to the host's pages and the most of them that a run has without a shard that names it
        runs, n, over = [None, *found[told].view("int64").tolist()], [len(group), *often[told].tolist()], [rest, *(often[told] - rest).tolist()]
        yield pa.RecordBatch.from_arrays([pa.array([host] * len(n), pa.string()), pa.array([shards] * len(n), pa.int32()), pa.array(runs, pa.int64()), pa.array(n, pa.int64()), pa.array(over, pa.int64())], ["host", "shards", "run", "n", "over"])


def _counts(batches):
    """Of each shard the pages of each of the host's candidates."""
    import numpy as np
    import pyarrow as pa

    for (host, _), (runs, need), group in _groups(batches, "runs", "need"):
        ids, inside, page, _, _, stream = runs_of(group)
        wanted = np.sort(np.array(runs, np.int64).view(np.uint64))
        here = inside & (wanted[np.minimum(np.searchsorted(wanted, ids), len(wanted) - 1)] == ids)
        at, often, _ = repeated(stream, np.flatnonzero(here), page[: len(ids)][here])
        found = ids[at]
        yield pa.RecordBatch.from_arrays([pa.array([host], pa.string()), pa.array([need], pa.float64()), pa.array([found.view("int64")], pa.list_(pa.int64())), pa.array([often], pa.list_(pa.int64()))], ["host", "need", "runs", "often"])


def host_runs(named: DataFrame, parts: int, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """of (host), runs: the hashes of the boilerplate runs of each host that has any."""
    sizes = named.groupBy("host").agg(F.sum(F.octet_length("html")).alias("bytes"), F.count("*").alias("pages"))
    count = F.least(F.ceil((F.coalesce("bytes", F.lit(0)) + 1) / shard_bytes), F.floor(F.col("pages") / SHARD_PAGES)).cast("int")
    shards = stored(sizes.select(F.col("host").alias("of"), count.alias("shards")).where("shards > 1"), "html-hosts")
    # both passes over the pages read one exchange: with the filter that a join would put below one of them
    spread = distinct_pages(named, shards).where("host is not null and shard is not null").repartition(parts, "host", "shard")
    shares = spread.sortWithinPartitions("host", "shard", "digest").mapInArrow(_shares, "host string, shards int, run long, n long, over long")
    shares = shares.groupBy("host", "run").agg(F.max("shards").alias("shards"), F.sum("n").alias("n"), F.sum("over").alias("over"))
    of_host = lambda c: F.max(F.when(F.col("run").isNull(), F.col(c))).over(Window.partitionBy("host"))
    shares = shares.withColumns({"need": F.greatest(F.lit(float(MIN_PAGES)), MIN_SHARE * of_host("n") - 1e-9), "most": F.col("over") + of_host("over")})
    likely = shares.where("run is not null and most >= need")
    lists = likely.where("shards > 1").groupBy("host", "shards", "need").agg(F.collect_list("run").alias("runs"))
    lists = lists.select("host", F.explode(F.sequence(F.lit(0), F.col("shards") - 1)).alias("shard"), "need", "runs")
    sums = spread.join(lists, ["host", "shard"]).sortWithinPartitions("host", "shard", "digest").mapInArrow(_counts, "host string, need double, runs array<long>, often array<long>")
    sums = sums.select("host", "need", F.explode(F.arrays_zip("runs", "often")).alias("x")).groupBy("host", "need", F.col("x.runs").alias("run")).agg(F.sum("x.often").alias("n"))
    decided = likely.where("shards = 1").select("host", "need", "run", "n").union(sums.select("host", "need", "run", "n")).where("n >= need")
    return stored(decided.groupBy(F.col("host").alias("of")).agg(F.sort_array(F.collect_list("run")).alias("runs")), "html-runs")


def main_text(pages: DataFrame, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """page_id, url, text, removed (blocks dropped as the host's boilerplate)."""
    named = _named(pages)
    runs = host_runs(named, input_partitions(pages, 16 << 20), shard_bytes)

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for batch in slices(batches):
            texts, removed = [], []
            for page, hot in zip(batch.column("html").to_pylist(), batch.column("runs"), strict=True):
                found = blocks(page)
                bad = boilerplate(found, np.sort(hot.values.to_numpy().view(np.uint64))) if found and hot.is_valid else [False] * len(found)
                texts.append("\n\n".join(b for b, out in zip(found, bad, strict=True) if not out))
                removed.append([b for b, out in zip(found, bad, strict=True) if out])
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), batch.column("url"), pa.array(texts, pa.string()), pa.array(removed, pa.list_(pa.string()))], ["page_id", "url", "text", "removed"])

    judged = named.join(bounded(runs), F.col("host") == F.col("of"), "left").select("page_id", "url", "html", "runs")
    return judged.mapInArrow(run, "page_id long, url string, text string, removed array<string>")
