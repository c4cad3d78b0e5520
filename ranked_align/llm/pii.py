"""PII spans: exact base patterns, then a skip-chain conditional random field for what they miss.

Base kinds are email, ip, card and phone, by the patterns of the contract. The field labels tokens
O, email, ip, card or phone, in every text that holds a node. Nodes are the tokens that could hold
data at all (a digit or an @); chain edges join nodes that only white space parts, and skip edges join
each node to the next one of the document with the same letters and digits, or with the same last
seven digits, so links are linear in the tokens. Loopy belief propagation (sum-product, damped, ROUNDS
rounds) spreads evidence along both: a phone number that once stands with its country code marks its
bare repetitions, and so do two spellings of one number; "+1 (743) 555-0123" is three nodes that
support each other. Tokens of base spans are clamped to their kind; the field only adds spans, base
spans always stay. A run of chained nodes of one kind whose beliefs reach CERTAIN is a span.

All potentials are learned: unary weights of a token's shape and of the shapes chained to it, a matrix for chain edges and a gain of equal
labels for each kind of skip edge, by pseudo-likelihood on TRAIN_DOCS generated labelled documents
(seeded), once on the driver; the weights travel with the code. In those documents, bare digits are as
often order numbers, dates and codes as data, and both repeat, so that a lone ambiguous number stays.

Defined cases: a null text is empty and has no spans; overlaps between kinds are all reported;
repeated rows are each answered; texts of any length are read whole; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import random
import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


KINDS = ("email", "ip", "card", "phone")
LABELS = ("O", *KINDS)
ROUNDS, DAMPING, CERTAIN = 8, 0.3, 0.8
TRAIN_DOCS, SEED = 3000, 17
#: Digits that complete a span: fewer go on into the next node, and what ends with fewer is none.
WHOLE = {"phone": 7, "card": 16}

_EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_MAIL_RUN_LEFT = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-@")
_DOTTED = re.compile(r"[0-9]+(?:\.[0-9]+)*")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")
_SHAPES = [re.compile(p) for p in (
    r"\+[0-9]{1,3}", r"\([0-9]{2,4}\)", r"[0-9]{3}[-.][0-9]{4}", r"\(?[0-9]{3}[-.)]+[0-9]{3}[-.][0-9]{4}", r"\+[0-9]{1,3}[-.(][0-9().-]+", r"[0-9]{4}", r"[0-9]{10}", r"1?[0-9]{10}",
    r"(?:19|20)[0-9]{2}[-/.][0-9]{1,2}[-/.][0-9]{1,2}", r"[0-9]{1,2}[-/.][0-9]{1,2}[-/.](?:19|20)?[0-9]{2}", r"v?[0-9]+(?:\.[0-9]+)+", r"[0-9]{4}(?:-[0-9]{4}){3}", r"[0-9]{3}-[0-9]{2}-[0-9]{4}", r"[0-9]+-[0-9]+",
)]
#: A node of the field: a token with a digit or an @, without the punctuation around it.
_NODE = re.compile(r"[^\s,;:!?\"'<>|]*[0-9@][^\s,;:!?\"'<>|]*")


def _luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(reversed(digits)):
        n = ord(d) - 48
        if k & 1:
            n = n * 2 - 9 if n > 4 else n * 2
        total += n
    return total % 10 == 0


def _emails(text: str) -> Iterator[tuple[int, int]]:
    at, n = text.find("@"), len(text)
    while at >= 0:
        lo = at
        while lo and text[lo - 1] in _MAIL_RUN_LEFT:
            lo -= 1
        hi = at
        while hi < n and text[hi] in _MAIL_RUN_LEFT:
            hi += 1
        for m in _run_emails(text, lo, hi):
            yield m
        at = text.find("@", hi)


def _run_emails(text: str, lo: int, hi: int) -> Iterator[tuple[int, int]]:
    """Matches inside one run of mail characters: each piece between @ signs is tried once."""
    at = text.find("@", lo, hi)
    start = lo
    while at >= 0:
        local = at
        while local > start and text[local - 1] != "@":
            local -= 1
        m = _EMAIL.match(text, local, hi) if local < at else None
        if m:
            yield m.span()
            start = m.end()
        at = text.find("@", max(at + 1, start), hi)


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """The contract's spans, by kind and start; positions count code points, ends are exclusive."""
    out: list[tuple[str, int, int]] = []
    if "@" in text:
        out += [("email", a, b) for a, b in _emails(text)]
    if not _DIGIT.search(text):
        return out
    if "." in text:
        for m in _DOTTED.finditer(text):
            part = m.group().split(".")
            if len(part) >= 4:
                at = m.start()
                for k in range(0, len(part) - 3, 4):
                    size = sum(map(len, part[k:k + 4])) + 3
                    if all(_at_most_255(x) for x in part[k:k + 4]):
                        out.append(("ip", at, at + size))
                    at += size + 1
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 16:
            digits = m.group().replace(" ", "").replace("-", "")
            if 16 <= len(digits) <= 19 and _luhn(digits):
                out.append(("card", *m.span()))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 8 <= sum(map(str.isdigit, m.group())) <= 15:
                out.append(("phone", *m.span()))
    return out


def _at_most_255(x: str) -> bool:
    x = x.lstrip("0")
    return len(x) < 3 or len(x) == 3 and x <= "255"


@lru_cache(1 << 14)
def features(token: str) -> np.ndarray:
    """Shape of a token; nothing of its identity."""
    digits = sum("0" <= c <= "9" for c in token)
    letters = sum(c.isalpha() for c in token)
    dots, at, plus, dash, par = (token.count(c) for c in ".@+-(")
    luhn = 16 <= digits <= 19 and letters == 0 and _luhn("".join(c for c in token if "0" <= c <= "9"))
    quad = dots == 3 and letters == 0 and all(p.isdigit() and len(p) <= 3 for p in token.split("."))
    domain = at == 1 and "." in token.rsplit("@", 1)[1] and letters > 0
    return np.array([
        1, at == 1, at > 1, domain, quad, luhn, digits == 0, 1 <= digits <= 3, 4 <= digits <= 6, digits == 7, 8 <= digits <= 15, 16 <= digits <= 19,
        digits > 19, letters > 0, letters > digits, plus > 0, dash > 0, dash > 2, par > 0, dots > 0, digits > 0 and letters == 0 and dots == 0,
        *(bool(p.fullmatch(token)) for p in _SHAPES),
    ], dtype=np.float64)


def observed(tokens: list[str], chained: np.ndarray) -> np.ndarray:
    """A row for each node: its features, and the shapes of the nodes before and after it that are chained to it."""
    own = np.stack([features(t) for t in tokens])
    shape = own[:, -len(_SHAPES):]
    before, after = np.zeros_like(shape), np.zeros_like(shape)
    at = np.flatnonzero(chained[:-1])
    before[at + 1], after[at] = shape[at], shape[at + 1]
    return np.concatenate([own, before, after], axis=1)


def _documents(size: int, seed: int) -> Iterator[list[list[tuple[str, int]]]]:
    """Generated documents: lists of phrases; a phrase is tokens with labels, parted by spaces. Words part phrases."""
    rng = random.Random(seed)
    digits = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    word = lambda: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rng.randint(2, 9)))
    pick = lambda *forms: [(t, k) for t, k in rng.choice(forms)]

    def phone() -> tuple:
        a, b, c, d = str(rng.randint(1, 99)), digits(3), digits(3), digits(4)
        sure = lambda: pick([(f"+{a}", 4), (f"({b})", 4), (f"{c}-{d}", 4)], [(f"+{a}-{b}-{c}-{d}", 4)], [(f"+{a}{b}{c}{d}", 4)], [(f"({b})", 4), (f"{c}-{d}", 4)], [(f"({b}){c}-{d}", 4)], [(f"{b}-{c}-{d}", 4)], [(f"{b}.{c}.{d}", 4)], [(f"+{a}", 4), (b, 4), (c, 4), (d, 4)])
        return sure, lambda: pick([(f"{a}{b}{c}{d}", 4)], [(f"{b}{c}{d}", 4)], [(f"{c}-{d}", 4)], [(f"{c}{d}", 4)], sure())

    def card() -> tuple:
        body = digits(15)
        body = next(body + x for x in "0123456789" if _luhn(body + x))
        parts = [body[k:k + 4] for k in range(0, 16, 4)]
        form = lambda: pick([(body, 3)], [("-".join(parts), 3)], [(p, 3) for p in parts])
        return form, form

    def mail() -> tuple:
        x = rng.choice([f"{word()}.{digits(2)}@{word()}.com", f"{word()}@{word()}.{word()}.org"])
        return (lambda: [(x, 1)],) * 2

    def ip() -> tuple:
        x = ".".join(str(rng.randint(0, 255)) for _ in range(4))
        return (lambda: [(x, 2)],) * 2

    def none() -> tuple:
        n = rng.choice([6, 7, 7, 8, 9, 10, 10, 11, 11, 12, 16, 16, 16])
        one = rng.choice([
            digits(rng.randint(1, 5)), digits(n), digits(n), f"{digits(3)}-{digits(4)}", word() + digits(rng.randint(1, 4)), digits(4) + word(), f"{rng.randint(1900, 2099)}-{rng.randint(10, 12)}-{rng.randint(10, 28)}",
            f"{rng.randint(1, 28)}.{rng.randint(1, 12)}.{rng.randint(1900, 2099)}", f"{rng.randint(1900, 2099)}", f"v{digits(1)}.{digits(1)}.{digits(2)}", f"{digits(1)}.{digits(1)}", f"{digits(1)}.{digits(2)}.{digits(1)}",
            digits(rng.randint(20, 40)), "".join(rng.choice("0123456789abcdef") for _ in range(rng.choice([8, 32, 40]))), "@" + word(), f"{digits(3)}-{digits(2)}-{digits(4)}", f"978-{digits(1)}-{digits(5)}-{digits(3)}-{digits(1)}", f"({digits(rng.randint(1, 4))})",
            f"{digits(2)}-{digits(2)}", f"{digits(4)}-{digits(4)}", f"+{digits(1)}", f"{digits(3)}.{digits(3)}.{digits(3)}.{rng.randint(256, 999)}", ".".join(digits(1) for _ in range(5)),
        ])
        luhn = 16 <= sum(c.isdigit() for c in one) <= 19 and _luhn("".join(c for c in one if c.isdigit()))
        return ((lambda: [(digits(4), 0)]) if luhn else (lambda: [(one, 0)]),) * 2

    for _ in range(size):
        phrases = []
        for make in rng.choices([phone, card, mail, ip, none], [4, 2, 1, 1, 8], k=rng.randint(1, 5)):
            first, again = make()
            phrases.append(first())
            phrases += [again() for _ in range(rng.choice([0, 0, 1, 1, 2]))]
            if rng.random() < 0.15:  # numbers that only stand beside each other
                phrases[-1] = phrases[-1] + [(digits(rng.randint(1, 3)), 0)]
        rng.shuffle(phrases)
        yield phrases


def _links(tokens: list[str]) -> list[tuple[int, int, int]]:
    """Skip edges: (node, later node, kind): 0 the same letters and digits, 1 the same last seven digits."""
    last: dict[tuple[int, str], int] = {}
    out = []
    for i, token in enumerate(tokens):
        for kind, key in _keys(token):
            j = last.get((kind, key))
            if j is not None and (kind == 0 or (j, i, 0) not in out[-1:]):
                out.append((j, i, kind))
            last[kind, key] = i
    return out


class Weights:
    """Potentials: unary (observations x labels), chain (labels x labels), skip (kinds x labels: gain of equal labels)."""

    def __init__(self, unary: np.ndarray, chain: np.ndarray, skip: np.ndarray):
        self.unary, self.chain, self.skip = unary, chain, skip

    def edge_potentials(self, kinds: np.ndarray) -> np.ndarray:
        """A matrix for each edge; kinds: -1 for a chain edge, else the kind of a skip edge."""
        table = np.stack([*(np.diag(s) for s in self.skip), self.chain])
        return table[kinds]


@lru_cache(1)
def weights(size: int = TRAIN_DOCS, steps: int = 500, seed: int = SEED) -> Weights:
    """Pseudo-likelihood: each node's label given its neighbours', by gradient descent with momentum."""
    x, label, left, right, near = [], [], [], [], []
    k = len(LABELS)
    for phrases in _documents(size, seed):
        tokens = [t for p in phrases for t, _ in p]
        own = [y for p in phrases for _, y in p]
        first = len(label)
        chained = np.concatenate([np.append(np.ones(len(p) - 1, bool), False) for p in phrases])
        x.append(observed(tokens, chained))
        label += own
        left += [np.zeros(k) for _ in own]
        right += [np.zeros(k) for _ in own]
        near += [np.zeros((2, k)) for _ in own]
        for i in (first + np.flatnonzero(chained)).tolist():
            right[i][label[i + 1]] += 1
            left[i + 1][label[i]] += 1
        for i, j, kind in _links(tokens):
            near[first + i][kind, own[j]] += 1
            near[first + j][kind, own[i]] += 1
    x, left, right, near = np.concatenate(x), np.stack(left), np.stack(right), np.stack(near)
    want = np.array(label)[:, None] == np.arange(k)
    parts = [np.zeros((x.shape[1], k)), np.zeros((k, k)), np.zeros((2, k))]
    speed = [np.zeros_like(p) for p in parts]
    for _ in range(steps):
        w, chain, skip = parts
        z = x @ w + left @ chain + right @ chain.T + near[:, 0] * skip[0] + near[:, 1] * skip[1]
        p = np.exp(z - z.max(axis=1, keepdims=True))
        p /= p.sum(axis=1, keepdims=True)
        d = (p - want) / len(x)
        slope = [x.T @ d + 1e-4 * w, left.T @ d + (right.T @ d).T + 1e-4 * chain, np.stack([(near[:, s] * d).sum(axis=0) for s in (0, 1)]) + 1e-4 * skip]
        for part, v, g in zip(parts, speed, slope):
            v *= 0.9
            v -= 0.4 * g
            part += v
    return Weights(*parts)


def beliefs(unary: np.ndarray, edges: np.ndarray, pair: np.ndarray, rounds: int = ROUNDS) -> np.ndarray:
    """Loopy sum-product; unary: log potentials (n, k); edges: pairs of nodes; pair: a (k, k) matrix of log potentials for each edge."""
    n, k = unary.shape
    total = unary
    if len(edges):
        src, dst = np.concatenate([edges, edges[:, ::-1]]).T
        m, half = len(src), len(edges)
        back = np.concatenate([np.arange(half) + half, np.arange(half)])
        table = np.concatenate([pair, pair.transpose(0, 2, 1)])
        msg = np.zeros((m, k))
        for _ in range(rounds):
            total = unary.copy()
            np.add.at(total, dst, msg)
            out = (total[src] - msg[back])[:, :, None] + table
            top = out.max(axis=1, keepdims=True)
            new = np.log(np.exp(out - top).sum(axis=1)) + top[:, 0]
            new -= new.max(axis=1, keepdims=True)
            msg = DAMPING * msg + (1 - DAMPING) * new
        total = unary.copy()
        np.add.at(total, dst, msg)
    z = np.exp(total - total.max(axis=1, keepdims=True))
    return z / z.sum(axis=1, keepdims=True)


def _keys(token: str) -> list[tuple[int, str]]:
    digits = "".join(c for c in token if "0" <= c <= "9")
    plain = "".join(c for c in token.lower() if c.isalnum())
    return [*([(0, plain)] if len(plain) > 2 else []), *([(1, digits[-7:])] if len(digits) >= 7 else [])]


def _bounds(text: str) -> list[tuple[int, int]]:
    """The nodes, without punctuation at their ends."""
    out = []
    for m in _NODE.finditer(text):
        token = m.group().rstrip(".-")
        if token.endswith(")") and "(" not in token:
            token = token.rstrip(").-")
        if token:
            out.append((m.start(), m.start() + len(token)))
    return out


def field_spans(text: str, base: list[tuple[str, int, int]], model: Weights | None = None) -> list[tuple[str, int, int]]:
    """Spans that the field adds: runs of chained nodes outside base spans whose belief in a kind is CERTAIN."""
    nodes = _bounds(text)
    if not nodes:
        return []
    model = model or weights()
    start = np.array([a for a, _ in nodes])
    end = np.array([b for _, b in nodes])
    clamp = np.zeros(len(nodes), np.int64)
    for kind, a, b in base:
        lo, hi = np.searchsorted(end, a, "right"), np.searchsorted(start, b, "left")
        clamp[lo:hi] = LABELS.index(kind)
    if (clamp > 0).all():
        return []
    tokens = [text[a:b] for a, b in nodes]
    chained = np.array([text[end[i]:start[i + 1]].isspace() for i in range(len(nodes) - 1)] + [False])
    chain = [(i, i + 1, -1) for i in np.flatnonzero(chained).tolist()]
    edges = np.array([*chain, *_links(tokens)], dtype=np.int64).reshape(-1, 3)
    unary = observed(tokens, chained) @ model.unary
    unary -= unary.max(axis=1, keepdims=True)
    fixed = clamp > 0
    unary[fixed] = -30.0
    unary[fixed, clamp[fixed]] = 0.0
    p = beliefs(unary, edges[:, :2], model.edge_potentials(edges[:, 2]))
    kind, sure = p.argmax(axis=1), p.max(axis=1) >= CERTAIN
    out, i = [], 0
    while i < len(nodes):
        if fixed[i] or not kind[i] or not sure[i]:
            i += 1
            continue
        name, j, size = LABELS[kind[i]], i, _digits(tokens[i])
        need = WHOLE.get(name, 0)
        while size < need and chained[j] and not fixed[j + 1] and kind[j + 1] == kind[i] and sure[j + 1]:
            j += 1
            size += _digits(tokens[j])
        if size >= need:
            out.append((name, nodes[i][0], nodes[j][1]))
        i = j + 1
    return out


def _digits(token: str) -> int:
    return sum("0" <= c <= "9" for c in token)


def _line(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in sorted(spans, key=lambda s: (KINDS.index(s[0]), s[1], s[2])))


def _find(model: Weights):
    empty = hashlib.sha256(b"").hexdigest()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            count = {k: np.zeros(len(batch), np.int64) for k in KINDS}
            sha, line = [empty] * len(batch), [""] * len(batch)
            for i, text in enumerate(batch.column("text")):
                text = text.as_py() or ""
                base = base_spans(text)
                if base:
                    for kind, _, _ in base:
                        count[kind][i] += 1
                    sha[i] = hashlib.sha256(_line(base).encode()).hexdigest()
                more = field_spans(text, base, model)
                if base or more:
                    line[i] = _line([*base, *more])
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id")} | {f"n_{k}": pa.array(v) for k, v in count.items()} | {"base_sha256": pa.array(sha, pa.string()), "spans": pa.array(line, pa.string())})

    return run


def find(docs: DataFrame) -> DataFrame:
    """Rows doc_id, n_email, n_ip, n_card, n_phone (base spans), base_sha256, spans (kind:start:end, comma-joined)."""
    base = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return base.mapInArrow(_find(weights()), "doc_id bigint, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base_sha256 string, spans string")


def redact(docs: DataFrame) -> DataFrame:
    """The documents with every span replaced by its kind in brackets; all other columns stay."""
    model = weights()

    @F.pandas_udf("string")
    def clean(texts):
        def one(text):
            if not text:
                return text
            base = base_spans(text)
            out, at = [], 0
            for kind, a, b in sorted([*base, *field_spans(text, base, model)], key=lambda s: (s[1], -s[2])):
                if a >= at:
                    out += [text[at:a], f"[{kind}]"]
                at = max(at, b)
            return "".join([*out, text[at:]])

        return texts.map(one)

    return docs.withColumn("text", clean("text"))
