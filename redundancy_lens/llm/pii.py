"""Personal data by patterns and a skip-chain conditional random field.

Base spans come from four patterns.  The field then labels every candidate string of a document (runs of digits
and separators, strings with an at sign): a unary potential from shape and neighbouring cue words, a chain
potential between neighbours, and skip potentials between strings that are equal or alike however far
apart they stand.  Loopy message passing carries the labels of base spans to their other
spellings, so an entity has one label in the whole document.

The unary, chain and skip weights are fitted together, by pseudo-likelihood, on a bounded sample of documents whose base spans are
the labels, each masked in turn.  Shape features that decide
the base patterns by themselves are left out, so the fit tells what the surroundings say.

Defined results: a null or empty text has no spans; base spans always stay; a candidate is added where its
belief in one label is at least ``least_belief``, it touches no base span and a path of skip links joins it to one.  Shape
and neighbours alone add nothing, whatever else stands in the document.
"""

from __future__ import annotations

import math
import re
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from redundancy_lens.llm.spans import scan_documents

KINDS = ("email", "ip", "card", "phone")
LABELS = ("other", *KINDS)

# The base patterns and their bounds.
DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
LOCAL = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-"
IP = re.compile(r"(?<![0-9])[0-9]++(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
CARD_DIGITS, PHONE_DIGITS, LARGEST_PART = (12, 19), (9, 15), 255

#: Documents that the weights are fitted on, and the longest that is taken: this bounds what the driver gets.
SAMPLE_DOCS, SAMPLE_CHARS = 2000, 20_000

NUMBER = re.compile(r"\+?[0-9][0-9 ().-]{5,}[0-9]")
UNSPACED = re.compile(r"[^ ]+")
MAIL = re.compile(r"[^\s<>,;:()\"']+")
CUES = re.compile(r"(?i)\b(?:tel|phone|call|fax|mobile|mail|e-mail|email|contact|card|visa|payment|ip|host|server|address)\b")
DIGIT = re.compile(r"[0-9]")


def _digits(text: str) -> str:
    return "".join(c for c in text if "0" <= c <= "9")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def emails(text: str) -> list[tuple[str, int, int]]:
    """The email pattern in time linear in the text: at each at sign, the run of local characters before it and the domain after."""
    out, floor, last = [], 0, -1
    at = text.find("@")
    while at >= 0:
        m = DOMAIN.match(text, at)
        lo = max(floor, last + 1)
        if m:
            head = text[lo:at]
            size = len(head) - len(head.rstrip(LOCAL))
            if size:
                out.append(("email", at - size, m.end()))
                floor = m.end()
        last = at
        at = text.find("@", at + 1)
    return out


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """The four patterns, leftmost and not overlapping within a kind; matches that fail their check are dropped."""
    out = emails(text) if "@" in text else []
    if DIGIT.search(text) is None:
        return out
    if "." in text:
        for m in IP.finditer(text):
            if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= LARGEST_PART for p in m[0].split(".")):
                out.append(("ip", *m.span()))
    for m in CARD.finditer(text):
        d = _digits(m[0])
        if CARD_DIGITS[0] <= len(d) <= CARD_DIGITS[1] and luhn(d):
            out.append(("card", *m.span()))
    if "+" in text:
        for m in PHONE.finditer(text):
            if PHONE_DIGITS[0] <= len(_digits(m[0])) <= PHONE_DIGITS[1]:
                out.append(("phone", *m.span()))
    return out


@dataclass
class Node:
    start: int
    end: int
    text: str
    mail: bool
    given: int = 0
    features: tuple[int, ...] = ()
    keys: tuple[str, ...] = field(default=())


N_FEATURES = 16


def nodes_of(text: str, base: list[tuple[str, int, int]]) -> list[Node]:
    """Candidates in text order. A base span is a node with a given label; other candidates must not touch one."""
    found = [Node(a, b, text[a:b], k == "email", KINDS.index(k) + 1) for k, a, b in base]
    more = [Node(*m.span(), m[0], True) for m in MAIL.finditer(text) if "@" in m[0][1:-1]] if "@" in text else []
    if DIGIT.search(text):
        for m in NUMBER.finditer(text):
            # more digits than any kind has are several numbers side by side
            parts = [(m.start(), m[0])] if len(_digits(m[0])) <= CARD_DIGITS[1] else [(m.start() + x.start(), x[0]) for x in UNSPACED.finditer(m[0])]
            more += [Node(at, at + len(part), part, False) for at, part in parts if len(_digits(part)) >= 7]
    taken = sorted((a, b) for _, a, b in base)
    i = 0
    for n in sorted(more, key=lambda n: n.start):
        while i < len(taken) and taken[i][1] <= n.start:
            i += 1
        if not (i < len(taken) and taken[i][0] < n.end):
            found.append(n)
    found.sort(key=lambda n: (n.start, n.end))
    for n in found:
        d = _digits(n.text)
        before = text[max(0, n.start - 24) : n.start]
        cue = CUES.search(before)
        n.features = (
            0,
            1 if n.mail else 2,
            3 + min(6, max(0, len(d) - 6) // 2),
            10 if cue else 11,
            12 if n.text.count(".") >= 3 else 13,
            14 if " " in n.text or "-" in n.text else 15,
        )
        n.keys = (n.text.rstrip(".").lower(), n.text.split("@")[0].lower() + "@") if n.mail else (d, "tail" + d[-9:])
    return found


def links_of(nodes: list[Node]) -> list[tuple[int, int, int]]:
    """(i, j, kind): chain links between neighbours (0), skip links to the last equal (1) or similar (2) string. Linear in the nodes."""
    links, last = [], {}
    for i, n in enumerate(nodes):
        linked = set()
        for kind, key in enumerate(n.keys, 1):
            if len(key) > 7 or n.mail and len(key) > 4:
                j = last.get((kind, key))
                if j is not None and j not in linked:
                    links.append((j, i, kind))
                    linked.add(j)
                last[kind, key] = i
        if i and i - 1 not in linked and n.start - nodes[i - 1].end <= 40:
            links.append((i - 1, i, 0))
    return links


def backed(nodes: list[Node], links: list[tuple[int, int, int]]) -> list[bool]:
    """Whether a path of skip links joins each node to a base span."""
    near: list[list[int]] = [[] for _ in nodes]
    for i, j, kind in links:
        if kind:
            near[i].append(j)
            near[j].append(i)
    out = [bool(n.given) for n in nodes]
    work = [i for i, given in enumerate(out) if given]
    while work:
        for j in near[work.pop()]:
            if not out[j]:
                out[j] = True
                work.append(j)
    return out


@dataclass
class Field:
    """Fitted weights: unary by feature and label, and one log-odds for sharing a label by kind of link."""

    unary: np.ndarray
    share: tuple[float, float, float]
    least_belief: float = 0.5
    rounds: int = 12

    def beliefs(self, nodes: list[Node], links: list[tuple[int, int, int]]) -> np.ndarray:
        """Loopy message passing with damping until messages settle; given labels are clamped."""
        n, k = len(nodes), len(LABELS)
        phi = np.stack([self.unary[list(x.features)].sum(axis=0) for x in nodes]) if n else np.zeros((0, k))
        for i, x in enumerate(nodes):
            if x.given:
                phi[i] = -30.0
                phi[i, x.given] = 0.0
        if links:
            a = np.array([[i, j] for i, j, _ in links])
            w = np.exp(np.array([self.share[kind] for *_, kind in links]))
            src, dst = np.concatenate([a[:, 0], a[:, 1]]), np.concatenate([a[:, 1], a[:, 0]])
            w, half = np.concatenate([w, w])[:, None], len(a)
            back = np.concatenate([np.arange(half, 2 * half), np.arange(half)])
            m = np.zeros((2 * half, k))
            for _ in range(self.rounds):
                total = phi.copy()
                np.add.at(total, dst, m)
                out = total[src] - m[back]
                out = np.exp(out - out.max(axis=1, keepdims=True))
                new = np.log(out.sum(axis=1, keepdims=True) + (w - 1) * out)
                new -= new.max(axis=1, keepdims=True)
                step = np.abs(new - m).max()
                m = 0.3 * m + 0.7 * new
                if step < 1e-4:
                    break
            np.add.at(phi, dst, m)
        p = np.exp(phi - phi.max(axis=1, keepdims=True)) if n else phi
        return p / p.sum(axis=1, keepdims=True) if n else p

    def scan(self, text: str) -> tuple[list, list]:
        """(base spans, all spans). Only what skip links join to a base span can be added, so a text without one is done."""
        base = base_spans(text)
        if not base:
            return base, base
        nodes = nodes_of(text, base)
        if len(nodes) == len(base):
            return base, base
        links = links_of(nodes)
        joined = backed(nodes, links)
        if sum(joined) == len(base):
            return base, base
        beliefs = self.beliefs(nodes, links)
        best = beliefs.argmax(axis=1)
        added = [(KINDS[b - 1], x.start, x.end) for x, b, p, ok in zip(nodes, best, beliefs.max(axis=1), joined, strict=True) if ok and not x.given and b and p >= self.least_belief]
        return base, base + added


#: Log-odds of sharing a label that hold before anything is seen, by kind of link (chain, equal, similar), and how firmly: equal strings are
#: taken for one entity, similar ones nearly so, neighbours for little.
PRIOR_SHARE, PRIOR_WEIGHT, PRIOR_UNARY = (math.log(2), math.log(60), math.log(20)), (0.05, 0.5, 0.5), 1e-3


def fit(texts: list[str], steps: int = 300) -> Field:
    """Unary, chain and skip weights fitted together by pseudo-likelihood on the texts' base spans.

    Every base span is masked in turn and predicted from its features and the labels of its neighbours in the field; a candidate that is no
    base span counts as 'other' unless a path of skip links joins it to one, for what it is then is what the field is to find.
    Skip links between base spans are rare, so the weights of links are drawn to ``PRIOR_SHARE`` (a Gaussian prior).
    """
    rows, labels, near = [], [], []
    for text in texts:
        nodes = nodes_of(text, base_spans(text))
        links = links_of(nodes)
        joined = backed(nodes, links)
        known = [x.given > 0 or not ok for x, ok in zip(nodes, joined, strict=True)]
        seen = np.zeros((len(nodes), len(PRIOR_SHARE), len(LABELS)))
        for i, j, kind in links:
            if known[j]:
                seen[i, kind, nodes[j].given] += 1
            if known[i]:
                seen[j, kind, nodes[i].given] += 1
        for x, ok, counts in zip(nodes, known, seen, strict=True):
            if ok:
                rows.append(x.features)
                labels.append(x.given)
                near.append(counts)
    w, share = np.zeros((N_FEATURES, len(LABELS))), np.array(PRIOR_SHARE)
    if rows:
        x = np.zeros((len(rows), N_FEATURES))
        np.put_along_axis(x, np.array(rows), 1.0, axis=1)
        y, c = np.eye(len(LABELS))[labels], np.stack(near)
        for _ in range(steps):
            z = x @ w + np.einsum("nkl,k->nl", c, share)
            p = np.exp(z - z.max(axis=1, keepdims=True))
            p /= p.sum(axis=1, keepdims=True)
            rest = (y - p) / len(rows)
            w += 0.5 * (x.T @ rest - PRIOR_UNARY * w)
            share += 0.5 * (np.einsum("nkl,nl->k", c, rest) - np.array(PRIOR_WEIGHT) * (share - PRIOR_SHARE))
    return Field(w, tuple(share.tolist()))


def fit_on(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", sample_docs: int = SAMPLE_DOCS) -> Field:
    """Fit on the ``sample_docs`` documents with the smallest hashed ids, of those that hold a digit or an at sign and have at most ``SAMPLE_CHARS`` characters.

    Their number sets a bound on the hashes that lets about one and a half times the sample through, so tasks send few texts whatever the input;
    rows of one id and text count once for the bound, and a null id has a hash too.
    """
    fit_for = F.col(text_col).rlike("[0-9@]") & (F.char_length(F.col(text_col)) <= SAMPLE_CHARS)
    text = F.col(text_col)
    chosen = docs.where(fit_for).select(F.xxhash64(F.coalesce(F.col(id_col).cast("string"), F.lit("")), text).alias("h"), text.alias("t"))
    n = chosen.count()
    share = min(1.0, (1.5 * sample_docs + 100) / max(1, n))
    bound = int(-(1 << 63) + share * ((1 << 64) - 1)) if share < 1 else (1 << 63) - 1
    return fit([r["t"] for r in chosen.where(F.col("h") <= F.lit(bound)).orderBy("h", "t").limit(sample_docs).collect()])


def scan_personal(docs: DataFrame, model: Field | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, base, spans, n_email, n_ip, n_card, n_phone) of every row; spans spelled ``kind:start:end``."""
    model = model or fit_on(docs, id_col, text_col)
    return scan_documents(docs, KINDS, lambda: model.scan, id_col, text_col)
