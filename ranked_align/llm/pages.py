"""Main text of web pages: a host suffix array over page token streams, after a structural pass.

Structure: markup is cut into blocks; blocks inside navigation, headers, footers, sidebars, notices,
adverts, forms, scripts, styles and comments are not content. If a page has an article (or else a
main element), its blocks are the page's stream; without one, all other blocks are.

Suffix array: the token streams of a host's pages are concatenated and their suffixes ranked by prefix
doubling to RUN tokens, all that is needed to find repeated runs of RUN tokens or more. Streams that
are equal are one page. What the number of distinct pages of a run decides:
- on a page without an article, runs on two pages or more are boilerplate: what they cover is removed
  and the unique runs stay;
- on a page with several articles, those that are covered whole are teasers and go if another is not;
- inside the article, only runs on SITE of all the host's pages, SITE_PAGES at least, go. Text that some
  pages share stays: copied articles and quoted lines are text, not boilerplate.

The suffix order is cut into groups of pages by the hash of their streams, and the groups' parts are
joined exactly, so the result does not depend on the number of groups or the size of a host:
1. scan: pages to streams, dealt by group in the one shuffle of the texts, which all steps reuse;
2. groups name their anchors (the least 4-token hash of each run) and learn which of them others have;
3. groups name the runs with such anchors and the number of their pages, which are summed by run;
4. groups mark what the sums decide.
Equal streams are in one group, so numbers of distinct pages add up. A line on a third of all pages is
one entry a group.

Defined cases: null html or no content: empty text; null or odd urls share the host ''; repeated
rows are answered each; unclosed or stray tags end with the enclosing element; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import html as _html
import re
from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ranked_align.llm import kernel as K
from ranked_align.llm import plans

RUN, ANCHOR, SITE, SITE_PAGES = 8, 4, 0.9, 10

_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<(/?)([A-Za-z][A-Za-z0-9:-]*)((?:[^<>"']|"[^"]*"|'[^']*')*)(?:>|(?=<)|\Z)|<[!?][^>]*(?:>|\Z)|[^<]+|<""", re.S)
_NAMED = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
#: Tags whose content is text only up to the end tag.
_RAW = {"script", "style", "textarea", "title", "noscript", "template", "iframe", "svg"}
_DROPPED = {"nav", "footer", "aside", "form", "head", "button", "select", "dialog", "menu"}
_VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr"}
_INLINE = {"a", "abbr", "b", "bdi", "bdo", "big", "cite", "code", "data", "del", "dfn", "em", "font", "i", "ins", "kbd", "label", "mark", "q", "s", "samp", "small", "span", "strong", "strike", "sub", "sup", "time", "tt", "u", "var", "wbr", "br", "img", "input", "link", "meta"}
#: Words in class, id or role that mark what is not the article.
_MARKS = re.compile(r"(?:^|[\s_-])(?:ads?|adverts?|advertisement|sponsor(?:ed)?|promo|banner|cookies?|consent|notice|gdpr|sidebar|nav|navbar|navigation|menu|breadcrumbs?|footer|masthead|comments?|replies|respond|disqus|share|sharing|social|related|newsletter|subscribe|signup|login|search|popup|modal|widget|toolbar|pagination|skip)(?:$|[\s_-])", re.I)
_READERS = re.compile(r"comment|repl(?:y|ies)|respond|disqus|related", re.I)


def blocks_of(page: str) -> tuple[bool, list[str], list[int]]:
    """Whether the page has an article or main element, its content blocks (of these elements, or of the page) and the element's number of each block."""
    stack: list[tuple[str, bool, str]] = []  # tag, starts a dropped part, its marks
    dropped = inside = 0
    out: dict[str, list[tuple[str, int]]] = {"article": [], "main": [], "": []}
    buffer: list[str] = []
    level = {"article": 0, "main": 0}
    root = {"article": 0, "main": 0}

    def flush() -> None:
        if buffer:
            text = " ".join(_html.unescape("".join(buffer)).split())
            buffer.clear()
            if text and not dropped:
                out[""].append((text, 0))
                for name in ("article", "main"):
                    if level[name]:
                        out[name].append((text, root[name]))

    def close(to: int) -> None:
        nonlocal dropped
        while len(stack) > to:
            tag, drops, _ = stack.pop()
            dropped -= drops
            if tag in level and not drops and level[tag]:
                level[tag] -= 1

    at, n = 0, len(page)
    low = None
    while at < n:
        m = _TOKEN.match(page, at)
        at = m.end()
        tag = m.group(2)
        if tag is None:
            first = page[m.start():m.start() + 2]
            if first[0] != "<" or m.end() - m.start() == 1:
                if not dropped:
                    buffer.append(m.group())
            continue
        tag = tag.lower()
        if m.group(1):
            if tag not in _INLINE:
                flush()
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == tag:
                    close(k)
                    break
            continue
        if tag in _RAW:
            low = page.lower() if low is None else low
            if len(low) != n:  # lower case may change lengths; then search without it
                found = re.compile(f"</{tag}", re.I).search(page, at)
                end = found.start() if found else -1
            else:
                end = low.find(f"</{tag}", at)
            if end < 0:
                if tag != "noscript":
                    at = n
                continue
            close_ = page.find(">", end)
            at = n if close_ < 0 else close_ + 1
            continue
        if tag in _INLINE:
            if tag == "br":
                buffer.append(" ")
            continue
        flush()
        if tag in _VOID:
            continue
        marks = " ".join(a or b or c for a, b, c in _NAMED.findall(m.group(3))) if m.group(3) else ""
        drops = tag in _DROPPED or bool(marks and _MARKS.search(marks)) or (tag == "header" and not level["article"])
        if tag == "p":
            # A paragraph ends the one before it.
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == "p":
                    close(k)
                    break
                if stack[k][0] not in _INLINE:
                    break
        if tag in level and not drops:
            if dropped and not any(d and (t == "aside" or _READERS.search(x)) for t, d, x in stack):
                close(next(k for k, s in enumerate(stack) if s[1]))  # an unclosed notice or menu does not hold the article
            if not dropped:
                root[tag] += not level[tag]
                level[tag] += 1
            else:
                drops = True
        stack.append((tag, drops, marks))
        dropped += drops
    flush()
    name = "article" if out["article"] else "main" if out["main"] else ""
    return bool(name), [x for x, _ in out[name]], [r for _, r in out[name]]


def suffix_ranks(token: np.ndarray, page: np.ndarray, depth: int = RUN) -> np.ndarray:
    """Rank of each suffix by its first `depth` tokens (a power of two), by prefix doubling; suffixes end with their page."""
    _, rank = np.unique(token, return_inverse=True)
    rank = rank.astype(np.int64) + 1
    step = 1
    while step < depth:
        next_ = np.zeros(len(rank), np.int64)
        next_[:-step] = np.where(page[:-step] == page[step:], rank[step:], 0) if len(rank) > step else 0
        _, rank = np.unique(rank * (len(rank) + 2) + next_, return_inverse=True)
        rank = rank.astype(np.int64) + 1
        step *= 2
    return rank


def distinct_pages(rank: np.ndarray, place: np.ndarray, content: np.ndarray) -> np.ndarray:
    """Of the suffix array cut to `place`: at each of these places, the number of distinct contents of its run."""
    order = place[np.lexsort((content[place], rank[place]))]
    r, c = rank[order], content[order]
    head = K.run_starts(r)
    run = np.cumsum(head) - 1
    n = np.bincount(run, weights=K.run_starts(r, c)).astype(np.int64) if len(order) else np.zeros(0, np.int64)
    out = np.zeros(len(rank), np.int64)
    out[order] = n[run]
    return out


class Group:
    """The streams of a group of pages: blocks, tokens, and the names of runs and their anchors."""

    def __init__(self, table: pa.Table):
        self.table, self.n = table, len(table)
        self.id = table.column("grp")[0].as_py() if self.n else None
        self.host = table.column("host").to_numpy().astype(np.int64).view(np.uint64)
        self.words = w = K.Words(*K.text_view(table.column("text")))
        self.page, self.first = w.row, w.first
        # A host's tokens are its own.
        self.token = K.mix(w.hash() ^ K.mix(self.host, 4)[w.row], 9) if len(w) else np.zeros(0, np.uint64)
        n = len(self.token)
        self.place = np.flatnonzero(w.row[:n - RUN + 1] == w.row[RUN - 1:]) if n >= RUN else np.zeros(0, np.int64)

    @property
    def anchor(self) -> np.ndarray:
        return K.sliding(K.mix(K.window_hash(self.token, ANCHOR), 13), RUN - ANCHOR + 1)

    @property
    def name(self) -> np.ndarray:
        return K.mix(K.window_hash(self.token, RUN), 12)

    @cached_property
    def content(self) -> np.ndarray:
        """A number for each distinct stream."""
        whole = np.zeros(self.n, np.uint64)
        full = np.flatnonzero(np.diff(self.first) > 0)
        if len(full):
            at = (np.arange(len(self.token)) - self.first[self.page]).astype(np.uint64)
            whole[full] = np.add.reduceat(K.mix(self.token ^ K.mix(at, 3)), self.first[:-1][full])
        return np.unique(whole, return_inverse=True)[1]

    def hosts(self) -> tuple[np.ndarray, np.ndarray]:
        """A name for each host and its number of distinct contents here."""
        host, at = np.unique(self.host, return_inverse=True)
        pair = np.unique(np.stack([at, self.content]), axis=1) if self.n else np.zeros((2, 0), np.int64)
        return K.mix(host, 77), np.bincount(pair[0], minlength=len(host)).astype(np.int64)


def _short(anchor: np.ndarray, buckets: int) -> np.ndarray:
    """Bucket and 32 bits of an anchor in one number; another anchor that shares them only makes its runs candidates too."""
    return ((anchor % K.U64(buckets)) << K.U64(32)) | (anchor >> K.U64(32))


def _anchors(buckets: int):
    def run(table: pa.Table) -> pa.Table:
        g = Group(table)
        key = np.unique(_short(g.anchor[g.place], buckets))
        bucket, first = np.unique(key >> K.U64(32), return_index=True)
        # Sorted values, byte plane by byte plane: the high bytes compress to almost nothing.
        keys = [x.view(np.uint8).reshape(-1, 4).T.tobytes() for x in np.split(key.astype(np.uint32), first[1:])] if len(key) else []
        return pa.table({"bucket": pa.array(bucket.astype(np.int32)), "grp": pa.array(np.full(len(bucket), g.id or 0, np.int64)), "keys": pa.array(keys, pa.binary())})

    return run


def _shared(table: pa.Table) -> pa.Table:
    """Of a bucket: the anchors that two groups have, told to each of them."""
    n = K.lengths(table.column("keys"), 4)
    planes = [np.frombuffer(x, np.uint8).reshape(4, -1).T for x in table.column("keys").to_pylist()]
    key = np.ascontiguousarray(np.concatenate(planes)).view(np.uint32).reshape(-1)
    _, at, count = np.unique(key, return_inverse=True, return_counts=True)
    keep = count[at] > 1
    left = np.append(0, np.cumsum(keep))[np.append(0, np.cumsum(n))]
    bucket = np.repeat(np.asarray(table.column("bucket").to_numpy(), np.uint64), n)[keep]
    return pa.table({"grp": table.column("grp"), "keys": K.packed((bucket << K.U64(32)) | key[keep], left)})


def _runs(buckets: int):
    def run(table: pa.Table, told: pa.Table) -> pa.Table:
        g = Group(table)
        if not g.n:
            return pa.table({"bucket": pa.array([], pa.int32()), "grp": pa.array([], pa.int64()), "keys": pa.array([], pa.binary()), "n": pa.array([], pa.binary())})
        place = g.place[np.isin(_short(g.anchor[g.place], buckets), K.unpacked(told.column("keys"), np.uint64))]
        name = g.name[place]
        order = np.lexsort((g.content[g.page[place]], name))
        head = K.run_starts(name[order])
        pages_of = np.bincount(np.cumsum(head) - 1, weights=K.run_starts(name[order], g.content[g.page[place[order]]])) if len(place) else np.zeros(0)
        host, pages = g.hosts()
        key, n = np.append(name[order[head]], host), np.append(pages_of, pages)
        out = K.chunked((key % K.U64(buckets)).astype(np.int64), {"keys": key, "n": n.astype(np.int32)})
        return pa.table({"bucket": out.column("bucket"), "grp": pa.array(np.full(len(out), g.id, np.int64)), "keys": out.column("keys"), "n": out.column("n")})

    return run


def _totals(table: pa.Table) -> pa.Table:
    """Of a bucket: the number of pages of each run over all groups, told where it is more than a group's own."""
    size = K.lengths(table.column("keys"), 8)
    key, n = K.unpacked(table.column("keys"), np.uint64), K.unpacked(table.column("n"), np.int32).astype(np.int64)
    at = np.unique(key, return_inverse=True)[1]
    total = np.bincount(at, weights=n).astype(np.int64)[at] if len(key) else n
    keep = total > n
    left = np.append(0, np.cumsum(keep))[np.append(0, np.cumsum(size))]
    return pa.table({"grp": table.column("grp"), "keys": K.packed(key[keep], left), "n": K.packed(total[keep], left)})


def _found(own_key: np.ndarray, own: np.ndarray, key: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Told numbers where there are any, else the own ones."""
    if not len(key):
        return own
    order = np.argsort(key)
    key, n = key[order], n[order]
    at = np.minimum(np.searchsorted(key, own_key), len(key) - 1)
    return np.where(key[at] == own_key, n[at], own)


def _covered(place: np.ndarray, size: int) -> np.ndarray:
    cover = np.zeros(size + 1, np.int64)
    np.add.at(cover, place, 1)
    np.add.at(cover, place + RUN, -1)
    return np.cumsum(cover[:-1]) > 0


def _texts(table: pa.Table, told: pa.Table) -> pa.Table:
    """Main texts of a group's pages."""
    g = Group(table)
    key, n = K.unpacked(told.column("keys"), np.uint64), K.unpacked(told.column("n"), np.int64)
    own = distinct_pages(suffix_ranks(g.token, g.page), g.place, g.content[g.page]) if len(g.token) else np.zeros(0, np.int64)
    count = _found(g.name[g.place], own[g.place], key, n)
    name, pages = g.hosts()
    pages = _found(name, pages, key, n)[np.searchsorted(np.unique(g.host), g.host)] if g.n else pages
    size = len(g.words)
    twice = _covered(g.place[count > 1], size)
    site = _covered(g.place[(count >= SITE_PAGES) & (count >= SITE * pages[g.page[g.place]])], size)
    out = []
    for p, (sure, text, roots) in enumerate(zip(table.column("sure").to_pylist(), table.column("text").to_pylist(), table.column("roots").to_pylist())):
        at, end = g.first[p], g.first[p + 1]
        roots = np.frombuffer(roots, np.int32)
        many = sure and len(roots) and roots[-1] > roots[0]
        mark = (site if sure else twice)[at:end]
        if not many and not mark.any():
            out.append(text.replace("\n", "\n\n"))
            continue
        parts = [x.split(" ") for x in text.split("\n")]
        edge = np.append(0, np.cumsum([len(x) for x in parts]))
        if many:
            seen = twice[at:end]
            unique = np.unique(roots[[not seen[a:b].all() for a, b in zip(edge[:-1], edge[1:])]])
        kept = (" ".join(x for x, gone in zip(part, mark[a:b]) if not gone) for part, a, b, r in zip(parts, edge[:-1], edge[1:], roots) if not many or not len(unique) or r in unique)
        out.append("\n\n".join(x for x in kept if x))
    return pa.table({"page_id": table.column("page_id"), "url": table.column("url"), "text": pa.array(out, pa.string()), "n_chars": pa.array([len(x) for x in out], pa.int64())})


def _parse(groups: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sure, roots, text, group = [], [], [], []
            for page in batch.column("html"):
                ok, blocks, root = blocks_of(page.as_py() or "")
                sure.append(ok)
                roots.append(np.array(root, np.int32).tobytes())
                text.append("\n".join(blocks))
                # Equal streams go to one group.
                group.append(int.from_bytes(hashlib.blake2b(" ".join(blocks).encode("utf-8", "replace"), digest_size=8).digest(), "little") % groups)
            yield pa.RecordBatch.from_pydict({
                "page_id": batch.column("page_id"), "url": batch.column("url"), "grp": pa.array(group, pa.int64()), "host": batch.column("host"),
                "sure": pa.array(sure, pa.bool_()), "roots": pa.array(roots, pa.binary()), "text": pa.array(text, pa.string()),
            })

    return run


def main_text(pages: DataFrame, groups: int | None = None) -> DataFrame:
    """Rows page_id, url, text, n_chars; one for each row. groups: parts of the suffix order, about 1 MB of input each."""
    host = F.lower(F.regexp_extract(F.coalesce(F.col("url").cast("string"), F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1))
    base = pages.select(F.col("page_id").cast("bigint").alias("page_id"), F.col("url").cast("string").alias("url"), F.xxhash64(host).alias("host"), F.col("html").cast("string").alias("html"))
    groups = groups or plans.bucket_count(pages, 1 << 20, 16, 1 << 30)
    buckets = plans.bucket_count(pages, 64 << 20, 16)
    parsed = base.mapInArrow(_parse(groups), "page_id bigint, url string, grp bigint, host bigint, sure boolean, roots binary, text string")
    dealt = parsed.groupBy("grp")
    shared = dealt.applyInArrow(_anchors(buckets), "bucket int, grp bigint, keys binary").groupBy("bucket").applyInArrow(_shared, "grp bigint, keys binary")
    runs = dealt.cogroup(shared.groupBy("grp")).applyInArrow(_runs(buckets), "bucket int, grp bigint, keys binary, n binary")
    totals = runs.groupBy("bucket").applyInArrow(_totals, "grp bigint, keys binary, n binary")
    return dealt.cogroup(totals.groupBy("grp")).applyInArrow(_texts, "page_id bigint, url string, text string, n_chars bigint")
