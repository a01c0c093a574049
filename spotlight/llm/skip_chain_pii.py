"""Personal data by a skip-chain conditional random field above base patterns.

Base patterns find emails, IPv4 addresses, payment cards and phone numbers. A chain over the
tokens around such material has node potentials from token shapes and neighbours, chain
potentials between adjacent tokens and skip edges between tokens that repeat or resemble
one another anywhere in the document, through a hub node where they are more than two; loopy sum-product messages make their labels agree. Tokens
without a digit, @ or + are in the graph where they are most of an address in the text; the others can only be outside. Node, chain and
skip weights are fitted together, by pseudo-likelihood of base labels on a bounded sample. Labelled tokens that stand
next to one another are one span.
"""

from __future__ import annotations

import hashlib
import re
from collections import defaultdict

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import sampled, tidied

KINDS = ("email", "ip", "card", "phone")
OUTSIDE = 0
FIT_ROWS = 1000  # rows with candidate tokens that the weights are fitted on, at most
FIT_CHARS = 50_000  # longer rows are left out of the fitting sample (all are scanned whole)
HASHED = 1 << 12
SKIP_PRIOR = 2.5  # the skip weight where the sample says nothing
STEPS, RATE = 150, 8.0
DIGITS = {"email": 0, "ip": 4, "card": 13, "phone": 7}  # fewest digits of an added span
LEAST = 0.9
ROUNDS = 200  # at most; messages stop when they have settled
SETTLED = 1e-3
NEAR = 0.8

DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
LOCAL = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-"
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DIGIT = re.compile(r"[0-9]")
TOKEN = re.compile(r"[^\s]+")
ACTIVE = re.compile(r"[^\s]*[0-9@+][^\s]*")
TRIM = "\"'!?,;:()[]{}<>|*#$%&"


def luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(reversed(digits)):
        v = int(d) * (1 + k % 2)
        total += v - 9 * (v > 9)
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """Leftmost non-overlapping emails, found from each @ outward in linear time."""
    out, floor, at = [], 0, text.find("@")
    while at >= 0:
        local = text[floor:at]
        start = floor + len(local.rstrip(LOCAL))
        m = DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append((start, m.end()))
            floor = m.end()
        else:
            floor = at + 1
        at = text.find("@", floor)
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) by kind as listed, then start; code points, end exclusive."""
    out = [("email", a, b) for a, b in emails(text)] if "@" in text else []
    if DIGIT.search(text):
        for m in IP.finditer(text):
            if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split(".")):
                out.append(("ip", *m.span()))
        for m in CARD.finditer(text):
            digits = re.sub(r"[\x20-]", "", m[0])
            if 13 <= len(digits) <= 19 and luhn(digits):
                out.append(("card", *m.span()))
        if "+" in text:
            for m in PHONE.finditer(text):
                if 9 <= len(re.sub(r"[^0-9]", "", m[0])) <= 15:
                    out.append(("phone", *m.span()))
    return out


def shape(token: str) -> str:
    bare = token.strip(TRIM)
    coarse = re.sub(r"[0-9]+", "9", re.sub(r"[^\W\d_]+", "a", bare))
    return f"{coarse[:24]}/{min(sum(c.isdigit() for c in bare), 20)}"


def slot(*parts) -> int:
    return int.from_bytes(hashlib.blake2b("\0".join(map(str, parts)).encode(), digest_size=4).digest(), "little") % HASHED


def features(tokens: list[str], k: int) -> list[int]:
    bare = tokens[k].strip(TRIM)
    before = shape(tokens[k - 1]) if k else "^"
    after = shape(tokens[k + 1]) if k + 1 < len(tokens) else "$"
    digits = sum(c.isdigit() for c in bare)
    own = shape(tokens[k])
    return [slot("s", own), slot("d", digits), slot("@", "@" in bare, "." in bare), slot("sb", own, before), slot("sa", own, after), slot("+", "+" in bare, digits > 0), slot("share", int(4 * digits / max(len(bare), 1)))]


def key_of(token: str) -> str:
    return token.strip(TRIM).lower()


def candidates(text: str) -> list[tuple[str, int, int]]:
    """Tokens that the field labels: those with a digit, @ or +, and words that are most of an address among them."""
    if not ("@" in text or "+" in text or DIGIT.search(text)):
        return []
    out = [(m[0], *m.span()) for m in ACTIVE.finditer(text)]
    keys = {key_of(t) for t, *_ in out if "@" in t}
    like = {k[: k.index("@")] for k in keys if "@" in k and k.index("@") >= NEAR * len(k)}
    if like:
        out = sorted(out + [(m[0], *m.span()) for m in TOKEN.finditer(text) if key_of(m[0]) in like], key=lambda c: c[1])
    return out


def labels(cands, spans) -> list[int]:
    """Base label of each candidate: the kind of the span that overlaps it most, else outside."""
    out, spans = [], sorted(spans, key=lambda s: s[1])
    for _, a, b in cands:
        best, kind = 0, OUTSIDE
        for k, s, e in spans:
            if s >= b:
                break
            if min(b, e) - max(a, s) > best:
                best, kind = min(b, e) - max(a, s), KINDS.index(k) + 1
        out.append(kind)
    return out


class Field:
    """Weights of nodes (hashed features by label), of chain edges (label by label) and of skip edges (for equal labels)."""

    def __init__(self, nodes: np.ndarray, chain: np.ndarray, skip: float = SKIP_PRIOR):
        self.nodes, self.chain, self.skip = nodes, chain, skip

    @classmethod
    def fit(cls, texts: list[str], steps: int = STEPS, rate: float = RATE) -> "Field":
        """Maximum pseudo-likelihood of base labels, by gradient steps on all weights together: each token's label given
        its features, its neighbours' labels and the share of each label among the tokens it is linked with."""
        n = len(KINDS) + 1
        rows, ys, left, right, linked = [], [], [], [], []
        for t in texts:
            cands = candidates(t)
            y = labels(cands, base_spans(t))
            tokens = [c[0] for c in cands]
            touch = [s[1] - e[2] <= 1 for e, s in zip(cands, cands[1:])]
            rows += [features(tokens, k) for k in range(len(tokens))]
            ys += y
            left += [y[k - 1] if k and touch[k - 1] else -1 for k in range(len(y))]
            right += [y[k + 1] if k + 1 < len(y) and touch[k] else -1 for k in range(len(y))]
            linked += shares(tokens, y, n)
        w, chain, skip = np.zeros((HASHED, n)), np.zeros((n, n)), SKIP_PRIOR
        w[:, OUTSIDE] += 0.2
        if not rows:
            return cls(w, chain, skip)
        x, y, share = np.array(rows), np.eye(n)[ys], np.array(linked)
        left, right = np.array(left), np.array(right)
        has_left, has_right, has_link = left >= 0, right >= 0, share.sum(1) > 0
        for _ in range(steps):
            z = w[x].sum(1) + skip * share
            z[has_left] += chain[left[has_left]]
            z[has_right] += chain[:, right[has_right]].T
            p = np.exp(z - z.max(1, keepdims=True))
            p /= p.sum(1, keepdims=True)
            off = (y - p) / len(x)
            g, c = np.zeros_like(w), np.zeros_like(chain)
            np.add.at(g, x.ravel(), np.repeat(off, x.shape[1], axis=0))
            np.add.at(c, left[has_left], off[has_left])
            np.add.at(c.T, right[has_right], off[has_right])
            w += rate * g - 1e-4 * w
            chain += rate * c - 1e-3 * chain
            skip = max(0.0, skip + rate * float((off * share)[has_link].sum()) - 1e-3 * (skip - SKIP_PRIOR))
        return cls(w, chain, skip)

    def beliefs(self, unary: np.ndarray, edges: list[tuple[int, int, np.ndarray]], rounds: int = ROUNDS) -> np.ndarray:
        """Marginals by damped loopy sum-product messages over edges (i, j, log potential by label of i and j).

        Messages go on until none changes by more than SETTLED, or for that many rounds.
        """
        n, m = unary.shape
        if edges:
            a = np.array([e[0] for e in edges] + [e[1] for e in edges])
            b = np.array([e[1] for e in edges] + [e[0] for e in edges])
            pot = np.array([e[2] for e in edges] + [e[2].T for e in edges])
            back = np.r_[len(edges) : 2 * len(edges), 0 : len(edges)]
            msg = np.zeros((len(a), m))
            for _ in range(rounds):
                into = unary.copy()
                np.add.at(into, b, msg)
                z = (into[a] - msg[back])[:, :, None] + pot
                top = z.max(1)
                new = top + np.log(np.exp(z - top[:, None, :]).sum(1))
                new -= new.max(1, keepdims=True)
                moved = np.abs(new - msg).max()
                msg = 0.5 * msg + 0.5 * new
                if moved <= SETTLED:
                    break
            unary = unary.copy()
            np.add.at(unary, b, msg)
        p = np.exp(unary - unary.max(1, keepdims=True))
        return p / p.sum(1, keepdims=True)

    def marginals(self, tokens: list[str], unary: np.ndarray, chain: list[tuple[int, int, np.ndarray]]) -> np.ndarray:
        """Beliefs of tokens with these node potentials under the chain's edges and the skip edges."""
        n, m = unary.shape
        links = skips(tokens)
        direct, spoke = self.skip * np.eye(m), spoke_bonus(m, self.skip) * np.eye(m)
        hubs = max((j for _, j in links), default=0) + 1 - n
        edges = chain + [(i, j, direct if i < n and j < n else spoke) for i, j in links]
        return self.beliefs(np.vstack([unary, np.zeros((max(hubs, 0), m))]), edges)[:n]

    def added(self, text: str, base: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
        """Spans beyond the base ones: candidates that the field labels with at least LEAST, apart from base spans."""
        cands = candidates(text)
        if not cands:
            return []
        tokens = [c[0] for c in cands]
        y = labels(cands, base)
        unary = np.array([self.nodes[features(tokens, k)].sum(0) for k in range(len(tokens))])
        for k, label in enumerate(y):  # base spans are evidence
            if label:
                unary[k, label] += 8.0
        chain = [(k, k + 1, self.chain) for k in range(len(cands) - 1) if cands[k + 1][1] - cands[k][2] <= 1]
        p = self.marginals(tokens, unary, chain)
        out: list[list] = []
        for k, (token, start, end) in enumerate(cands):
            kind = int(p[k].argmax())
            if not kind or y[k] or p[k, kind] < LEAST:
                continue
            bare = token.strip(TRIM)
            if not bare:
                continue
            start += token.index(bare)
            if out and out[-1][0] == kind and out[-1][3] == k - 1 and cands[k][1] - cands[k - 1][2] <= 1:
                out[-1][2:] = [start + len(bare), k]
            else:
                out.append([kind, start, start + len(bare), k])
        found = [(KINDS[kind - 1], a, b) for kind, a, b, _ in out]
        enough = lambda kind, a, b: sum(c.isdigit() for c in text[a:b]) >= DIGITS[kind]
        return [s for s in found if enough(*s) and not any(a < s[2] and s[1] < b for _, a, b in base)]


def spoke_bonus(labels: int, bonus: float = SKIP_PRIOR) -> float:
    """Bonus of a hub's edges at which two of them in a row bind as one direct edge of this bonus does."""
    r = np.exp(bonus)
    return float(np.log(r + np.sqrt(r * r + r * (labels - 2) - (labels - 1))))


def shares(tokens: list[str], y: list[int], n: int) -> list[list[float]]:
    """For each token the share of each label among the tokens it is linked with, by an edge or through a hub."""
    around: list[list[int]] = [[] for _ in tokens]
    hubs: dict[int, list[int]] = defaultdict(list)
    for i, j in skips(tokens):
        if i < len(tokens) and j < len(tokens):
            around[i].append(y[j])
            around[j].append(y[i])
        elif i < len(tokens):
            hubs[j].append(i)
    counts = [np.bincount(a, minlength=n).astype(float) if a else np.zeros(n) for a in around]
    for group in hubs.values():
        total = np.bincount([y[i] for i in group], minlength=n)
        for i in group:
            counts[i] += total
            counts[i][y[i]] -= 1
    return [(c / c.sum() if c.sum() else c).tolist() for c in counts]


def skips(tokens: list[str]) -> list[tuple[int, int]]:
    """Skip edges among tokens that repeat and keys alike; numbers from len(tokens) up are hubs, always second.

    All tokens of a key, or all keys with the same seven or more digits, are linked directly where they are two, else
    through a hub, so each is two steps from any other. A key is linked with every key that it is a prefix of at least
    NEAR of, by its hub or only token. Edges grow with the tokens, those of prefixes with their characters.
    """
    where: dict[str, list[int]] = {}
    for k, t in enumerate(tokens):
        key = t.strip(TRIM).lower()
        if len(key) >= 4:
            where.setdefault(key, []).append(k)
    out: list[tuple[int, int]] = []
    hubs = len(tokens)

    def together(group: list[int]) -> int:
        """Links a group and returns the node that stands for it."""
        nonlocal hubs
        if len(group) == 2:
            out.append((group[0], group[1]))
        if len(group) <= 2:
            return group[0]
        out.extend((k, hubs) for k in group)
        hubs += 1
        return hubs - 1

    stands = {key: together(group) for key, group in where.items()}
    digits = defaultdict(list)
    for key, k in stands.items():
        d = re.sub(r"[^0-9]", "", key)
        if len(d) >= 7:
            digits[d].append(k)
    for same in digits.values():
        together(same)
    shorter: list[str] = []  # prefixes of the key at hand, each of the next
    for key in sorted(stands):
        while shorter and not key.startswith(shorter[-1]):
            shorter.pop()
        for own in reversed(shorter):
            if len(own) < NEAR * len(key):
                break
            out.append(tuple(sorted((stands[own], stands[key]))))
        shorter.append(key)
    return out


def fit(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> Field:
    """Field fitted on at most FIT_ROWS rows with an @ or a long digit run, chosen by a hash."""
    some = docs.select(F.col(id_col).cast("long").alias("k"), F.col(text_col).cast("string").alias("t")).where((F.length("t") <= FIT_CHARS) & F.col("t").rlike("@|[0-9]{4}"))
    return Field.fit([r["t"] for r in sampled(some, FIT_ROWS, "k", "t").collect()])


def find(docs: DataFrame, field: Field | None = None, id_col: str = "doc_id", text_col: str = "text", masked: bool = False, keep: list[str] | None = None) -> DataFrame:
    """doc_id, base (array of kind, start, end), added (the same) of every row; with masked, the text with spans replaced by [KIND].

    The field labels every document with candidate tokens, with or without base spans.
    keep: other columns to carry. A null text counts as empty (and stays null when masked); null and repeated ids are
    kept; an empty table gives no rows. Whole texts are read, one at a time, so memory is bounded by the longest.
    """
    field = field or fit(docs, text_col, id_col)
    keep = keep or []

    def run(batches):
        import pyarrow as pa

        kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
        for batch in batches:
            one, two, texts = [], [], []
            for cell in batch.column(1):
                text = cell.as_py()
                base = base_spans(text) if text else []
                more = field.added(text, base) if text else []
                one.append([{"kind": k, "start": a, "end": b} for k, a, b in base])
                two.append([{"kind": k, "start": a, "end": b} for k, a, b in more])
                if masked:
                    texts.append(mask(text, base + more) if base or more else text)
            cols = [batch.column(0), pa.array(one, kind), pa.array(two, kind), *([pa.array(texts, pa.string())] if masked else []), *[batch.column(2 + k) for k in range(len(keep))]]
            yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "base", "added", *(["text"] if masked else []), *[f"keep{k}" for k in range(len(keep))]])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), *[F.col(c).alias(f"keep{k}") for k, c in enumerate(keep)])
    spans = "array<struct<kind:string,start:long,end:long>>"
    more = "".join(f", keep{k} {rows.schema[f'keep{k}'].dataType.simpleString()}" for k in range(len(keep)))
    out = rows.mapInArrow(tidied(run), f"doc_id long, base {spans}, added {spans}{', text string' * masked}{more}")
    return out.withColumnsRenamed({f"keep{k}": c for k, c in enumerate(keep)}) if keep else out


def mask(text: str, spans) -> str:
    """Text with each span, or overlapping spans together, replaced by the first's kind in brackets."""
    out, at = [], 0
    for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
        if a < at:
            if b > at:
                at = b
            continue
        out += [text[at:a], f"[{kind.upper()}]"]
        at = b
    return "".join([*out, text[at:]])


def joined(spans) -> "F.Column":
    """kind:start:end of an array of spans, by kind as listed, then start, comma-joined."""
    rank = lambda s: F.array_position(F.array(*map(F.lit, KINDS)), s["kind"])
    keyed = F.array_sort(F.transform(spans, lambda s: F.struct(rank(s).alias("r"), s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind"))))
    return F.array_join(F.transform(keyed, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
