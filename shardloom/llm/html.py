"""Main text of web pages: structure first, then nearest-URL page differencing for what it leaves open.

A page is cut into lines at block tags.  Elements that never hold main text (menus, page
headers and footers, sidebars, forms, scripts, styles, and elements whose class or id names
an advert, a notice, comments and the like) are left out; html, body, main parts and articles
are not judged by their class, but an article that names itself so (its first word) declares no
main part, and is a comment if it lies in another article.  What is left may still hold boilerplate, so
every page is paired with the page of the same host whose path is nearest in path order (the
neighbour with the smaller edit distance, the earlier one in a tie), the lines of both are aligned by
longest common subsequence, and the shared lines are deleted.  Last comes a check against what the
page itself says: if it declares its main part (article, main or role="main" among the parsed elements)
and that part keeps a line, lines inside it that a neighbour shares are restored, and lines outside go.

Only keys of lines are paired and aligned; what comes back to a page is a bit for each line.

Pages are brought into host and path order by a range partitioning of narrow rows, so a host
with a third of all pages is many partitions; only the last and first row of each partition
are passed to its neighbours.

Edge cases: a null html is empty, and its text too; a null url belongs to the empty host;
pages alone on their host lose no lines; repeated pages are paired like others, so equal
pages without a declared main part keep nothing; unclosed and misnested tags end with the
element around them; a page of any length is read whole; an empty table gives no rows.
"""

from __future__ import annotations

import html as entities
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, table
from .scan import slices

# fixed values: element names of HTML
BLOCKS = frozenset(
    "address article aside blockquote body br center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol option p pre section select summary table tbody td tfoot th thead title tr ul".split()
)
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
DROPPED = frozenset("head title nav footer aside form button select option textarea iframe object menu dialog svg math template noscript".split())
TEXTUAL = frozenset("blockquote dd dt em h1 h2 h3 h4 h5 h6 li p pre span strong td th".split())
# page furniture by the words of class and id
FURNITURE = re.compile(
    r"(?:^|[\s_-])(?:ads?|adverts?|advertisement|sponsor(?:ed)?|promo|banner|cookies?|consent|notice|alert|popup|modal|newsletter|subscribe|share|social|related|recommended|comments?|replies|respond|sidebar|side|menu|nav|navbar|navigation|breadcrumbs?|pagination|footer|masthead|widget|login|search)(?:$|[\s_-])",
    re.I,
)
_RAW = re.compile(r"<!--.*?(?:-->|\Z)|<svg\b(?:[^<>\"']|\"[^\"]*\"|'[^']*')*/>|<(script|style|noscript|template|textarea|iframe|svg)\b[^>]*>.*?(?:</\1\s*>|\Z)|<[!?][^>]*>", re.S | re.I)
_TAG = re.compile(r"<(/?)([a-zA-Z][^\s/>]*)((?:[^<>\"']|\"[^\"]*\"|'[^']*')*)>")
_NAMED = re.compile(r"\b(?:class|id|role)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+)", re.I)
_ROLE = re.compile(r"(?<![\w-])role\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+)", re.I)


def _furniture(name: str, attributes: str, in_article: bool) -> tuple[bool, bool]:
    """Whether an element is left out, and whether it is a main part."""
    if name in DROPPED:
        return True, False
    if not attributes:
        return False, name in ("article", "main")
    role = _ROLE.search(attributes)
    if name == "main" or role and "main" in role.group(1).strip("\"'").lower().split():
        return False, True
    marks = " ".join(x.strip("\"'") for x in _NAMED.findall(attributes))
    if name == "article":
        named = bool(marks.strip() and FURNITURE.search(marks.split(maxsplit=1)[0]))
        return named and in_article, not named
    if name in TEXTUAL:  # "search results" may name a paragraph of the article; "ad" doesn't
        return bool(marks.strip()) and all(map(FURNITURE.search, marks.split())), False
    return name not in ("html", "body") and bool(marks and FURNITURE.search(marks)), False


def lines(page: str) -> tuple[list[str], list[bool], list[bool]]:
    """Lines of a page, which are left out by structure, and which lie in a declared main part."""
    page = _RAW.sub(" ", page) if "<" in page else page
    out, dropped, mains, now = [], [], [], []
    stack: list[tuple[str, bool, bool]] = []
    drop = main = False
    at = 0

    def flush():
        if now:
            text = " ".join(entities.unescape("".join(now)).split())
            if text:
                out.append(text)
                dropped.append(drop)
                mains.append(main)
            now.clear()

    for m in _TAG.finditer(page):
        if m.start() > at:
            now.append(page[at : m.start()])
        at = m.end()
        closing, name, attributes = m.group(1), m.group(2).lower(), m.group(3)
        if name in BLOCKS:
            flush()
        if name in VOID or attributes.endswith("/"):
            continue
        if not closing:
            if name == "header" and not main:
                own, holds = True, False
            elif name in BLOCKS or attributes:
                own, holds = _furniture(name, attributes, name == "article" and any(x[0] == "article" for x in stack))
            else:
                own, holds = name in DROPPED, False
            if own != drop and own or holds and not main:
                flush()
            # only elements that matter for what is inside, or that others may close, are kept
            if own or holds or name in BLOCKS and name not in ("p", "li", "td", "th", "tr", "dt", "dd"):
                stack.append((name, drop, main))
                drop, main = drop or own, main or holds
            elif attributes and own:
                stack.append((name, drop, main))
        else:
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == name:
                    flush()
                    drop, main = stack[i][1], stack[i][2]
                    del stack[i:]
                    break
    if at < len(page):
        rest = page[at:]
        cut_tag = rest.rfind("<")
        if cut_tag >= 0 and re.match(r"</?[a-zA-Z!]", rest[cut_tag:]) and ">" not in rest[cut_tag:]:
            rest = rest[:cut_tag]
        now.append(rest)
    flush()
    return out, dropped, mains


def main_text(page: str) -> str | None:
    """The lines of the declared main part, or None if no line is in one that is kept."""
    text, dropped, mains = lines(page)
    kept = [x for x, d, m in zip(text, dropped, mains) if m and not d]
    return " ".join(kept) if kept else None


def declared_text(page: str) -> str:
    return main_text(page) or ""


_CELLS = 1 << 22


def _lengths(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Lengths of the longest common subsequences of a and each beginning of b."""
    row = np.zeros(len(b) + 1, np.int32)
    for x in a:
        row[1:] = np.maximum.accumulate(np.where(b == x, row[:-1] + 1, row[1:]))
    return row


def _kept(a: np.ndarray, b: np.ndarray, keep: np.ndarray) -> None:
    """Marks a longest common subsequence of a and b.  A table of more than _CELLS cells is cut in two, where the halves' lengths add up to most."""
    both = np.intersect1d(a, b)
    at, a, b = np.flatnonzero(np.isin(a, both)), a[np.isin(a, both)], b[np.isin(b, both)]
    if not len(a) or not len(b):
        return
    if len(a) * len(b) > _CELLS and len(a) > 1:
        half, part = len(a) // 2, np.zeros(len(a), bool)
        cut = int((_lengths(a[:half], b) + _lengths(a[half:][::-1], b[::-1])[::-1]).argmax())
        _kept(a[:half], b[:cut], part[:half])
        _kept(a[half:], b[cut:], part[half:])
        keep[at] = part
        return
    if len(a) == 1:
        keep[at] = True
        return
    rows = np.zeros((len(a) + 1, len(b) + 1), np.int32)
    for i in range(len(a) - 1, -1, -1):
        # the longest from (i, j): below, or one more than diagonally below where equal, or the best to the right
        best = np.where(b == a[i], rows[i + 1, 1:] + 1, rows[i + 1, :-1])
        rows[i, :-1] = np.maximum.accumulate(best[::-1])[::-1]
    i = j = 0
    while i < len(a) and j < len(b):
        if a[i] == b[j]:
            keep[at[i]] = True
            i, j = i + 1, j + 1
        elif rows[i + 1, j] >= rows[i, j + 1]:
            i += 1
        else:
            j += 1


def lcs(own: np.ndarray, other: np.ndarray) -> np.ndarray:
    """Which of `own` are in a longest common subsequence with `other`; memory is linear in the lines."""
    n, m = len(own), len(other)
    keep = np.zeros(n, bool)
    differ = np.flatnonzero(own[: min(n, m)] != other[: min(n, m)])
    head = int(differ[0]) if len(differ) else min(n, m)
    rest = min(n, m) - head
    differ = np.flatnonzero(own[n - rest :][::-1] != other[m - rest :][::-1])
    tail = int(differ[0]) if len(differ) else rest
    keep[:head] = True
    keep[n - tail :] = tail > 0
    _kept(own[head : n - tail], other[head : m - tail], keep[head : n - tail])
    return keep


def _line_keys(text: list[str]) -> np.ndarray:
    import xxhash

    return np.fromiter((xxhash.xxh3_64_intdigest(x) for x in text), np.uint64, len(text)).view(np.int64)


def _row_key(keys: np.ndarray) -> int:
    """One number for all lines of a page, in order."""
    import xxhash

    return int(np.uint64(xxhash.xxh3_64_intdigest(keys.tobytes())).view(np.int64))


def _neighbours(pages: DataFrame) -> DataFrame:
    """(page_id, url, at, other, keys): for each page its line keys, their number `at`, and the line keys of the page nearest by URL, null if it is alone on its host."""
    kind = dict(pages.dtypes)["page_id"]

    def keys(batches):
        for part in slices(batches, "html", 2 << 20):
            found = [_line_keys(lines(x or "")[0]) for x in part.column(2).to_pylist()]
            ends = np.cumsum([0, *map(len, found)]).astype(np.int32)
            values = np.concatenate(found) if found else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.ListArray.from_arrays(pa.array(ends), pa.array(values)), pa.array([_row_key(x) for x in found], pa.int64())], ["page_id", "url", "keys", "at"])

    bare = F.regexp_replace(F.coalesce("url", F.lit("")), r"^[a-zA-Z][a-zA-Z0-9+.-]*://|[?#].*$", "")
    narrow = pages.select("page_id", "url", "html").mapInArrow(keys, f"page_id {kind}, url string, keys array<long>, at long")
    placed = narrow.withColumns({"host": F.lower(F.regexp_extract(bare, r"^[^/]*", 0)), "path": F.regexp_extract(bare, r"^[^/]*(.*)$", 1)})
    order = ["host", "path", "page_id", "keys"]
    dealt = cut(placed.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()))
    within = Window.partitionBy("_part").orderBy(*order)
    row = F.struct("host", "path", "keys")
    seen = dealt.withColumns({"_row": row, "_rank": F.row_number().over(within), "_last": F.lead(F.lit(1)).over(within).isNull()})
    seen = seen.withColumns({"_before": F.lag("_row").over(within), "_after": F.lead("_row").over(within)})
    # two rows of each partition, in one small table: what stands before the first and after the last
    edges = seen.where((F.col("_rank") == 1) | F.col("_last")).select("_part", "_rank", "_row")
    across = Window.orderBy("_part", "_rank")
    linked = edges.select("_part", "_rank", F.lag(F.struct("_part", "_row")).over(across).alias("_b"), F.lead(F.struct("_part", "_row")).over(across).alias("_a"))
    foreign = lambda c: F.when(F.col(f"{c}._part") != F.col("_part"), F.col(f"{c}._row"))
    outside = linked.select("_part", "_rank", foreign("_b").alias("_ob"), foreign("_a").alias("_oa"))
    both = seen.join(outside, ["_part", "_rank"], "left").withColumns({"_before": F.coalesce("_before", "_ob"), "_after": F.coalesce("_after", "_oa")})
    same = lambda c: F.when(F.col(f"{c}.host") == F.col("host"), F.levenshtein("path", f"{c}.path"))
    b, a = same("_before"), same("_after")
    other = F.when(b.isNotNull() & (a.isNull() | (b <= a)), F.col("_before.keys")).when(a.isNotNull(), F.col("_after.keys"))
    return both.select("page_id", "url", "at", other.alias("other"), "keys")


def _shared(pages: DataFrame) -> DataFrame:
    """(page_id, url, at, shared): a bit for each line of every page, set if the page nearest by URL has the line too."""
    kind = dict(pages.dtypes)["page_id"]

    def aligned(batches):
        for b in batches:
            own, other = b.column(3), b.column(4)
            bits = []
            for mine, near in zip(own, other):
                keys = mine.values.to_numpy(zero_copy_only=False)
                same = lcs(keys, near.values.to_numpy(zero_copy_only=False)) if near.is_valid else np.zeros(len(keys), bool)
                bits.append(np.packbits(same).tobytes())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), b.column(5), pa.array(bits, pa.binary())], ["page_id", "url", "at", "choice", "shared"])

    near = _neighbours(pages).select("page_id", "url", "at", "keys", "other", F.xxhash64("other").alias("choice"))
    bits = near.mapInArrow(aligned, f"page_id {kind}, url string, at long, choice long, shared binary")
    # equal rows are one here; rows of one page_id and url with other lines are not
    return bits.groupBy("page_id", "url", "at").agg(F.min_by("shared", "choice").alias("shared"))


def kept_lines(text: list[str], place: list[int], mains: list[bool], shared: np.ndarray) -> list[str]:
    """What is left of the lines that structure keeps: those that the nearest page lacks; in a page that declares its main part, exactly that part."""
    if any(mains):
        # a neighbour may quote the article, and what stands outside of it is furniture though no neighbour has it
        return [x for x, m in zip(text, mains) if m]
    return [x for x, k in zip(text, place) if not shared[k]]


def extract(pages: DataFrame) -> DataFrame:
    """(page_id, url, text) of every row of pages."""
    kind = dict(pages.dtypes)["page_id"]
    source = pages.select("page_id", "url", "html")

    def candidates(batches):
        for part in slices(batches, "html", 2 << 20):
            at, text, place, mains = [], [], [], []
            for page in part.column(2).to_pylist():
                x, dropped, main = lines(page or "")
                at.append(_row_key(_line_keys(x)))
                kept = [k for k, d in enumerate(dropped) if not d]
                # what a declared main part leaves out isn't sent: the check would drop it
                kept = [k for k in kept if main[k]] or kept
                place.append(kept)
                # lines hold no line breaks; packed, since they are most of what is shuffled
                text.append(zlib.compress("\n".join(x[k] for k in kept).encode(), 6))
                mains.append([main[k] for k in kept])
            yield pa.RecordBatch.from_arrays(
                [part.column(0), part.column(1), pa.array(at, pa.int64()), pa.array(text, pa.binary()), pa.array(place, pa.list_(pa.int32())), pa.array(mains, pa.list_(pa.bool_()))],
                ["page_id", "url", "at", "lines", "place", "mains"],
            )

    def joined(batches):
        for b in batches:
            rows = zip(*(b.column(k).to_pylist() for k in range(2, 6)))
            out = [" ".join(kept_lines(zlib.decompress(text).decode().split("\n") if place else [], place, mains, np.unpackbits(np.frombuffer(shared, np.uint8)))) for text, place, mains, shared in rows]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(out, pa.string())], ["page_id", "url", "text"])

    mine = source.mapInArrow(candidates, f"page_id {kind}, url string, at long, lines binary, place array<int>, mains array<boolean>").alias("s")
    near = _shared(source).alias("n")
    on = F.col("s.page_id").eqNullSafe(F.col("n.page_id")) & F.col("s.url").eqNullSafe(F.col("n.url")) & (F.col("s.at") == F.col("n.at"))
    met = mine.join(near, on).select("s.page_id", "s.url", "s.lines", "s.place", "s.mains", "n.shared")
    return met.mapInArrow(joined, f"page_id {kind}, url string, text string")


def op10_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages")).withColumn("n_chars", F.length("text").cast("long"))


OP10_SQL = r"""
WITH a AS (
  SELECT page_id, url, regexp_extract(coalesce(html, ''), '(?s)<article[^>]*>(.*?)</article>', 1) AS t FROM pages
), b AS (
  SELECT page_id, url, regexp_replace(regexp_replace(t, '</?(p|h1|br)[^>]*>', ' ', 'g'), '<[^>]*>', '', 'g') AS t FROM a
), c AS (
  SELECT page_id, url, replace(replace(replace(replace(replace(t, '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&#x27;', ''''), '&amp;', '&') AS t FROM b
)
SELECT page_id, url, trim(regexp_replace(t, '\s+', ' ', 'g')) AS text, length(trim(regexp_replace(t, '\s+', ' ', 'g')))::BIGINT AS n_chars FROM c
"""
