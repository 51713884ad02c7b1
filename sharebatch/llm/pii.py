"""Personal data by patterns and a skip-chain conditional random field.

Pattern matches (email, ip, card, phone) are reported as they are.  Beside them the field labels *units*, tokens with an
at sign and runs of digits with separators that hold at least ``MIN_DIGITS`` digits; any other token can only be
"other" and needs no node.  Units of a document are connected

* in a chain, where they lie at most ``CHAIN_GAP`` code points apart, and
* by skip edges between repeats of the same or a similar unit (equal address, or equal last digits): each repeat with every
  recognised mention of its key, or, where a key has none, with the next repeat,

so that one clearly recognised mention carries over to its repeats in other forms, however many there are.  Units inside a
pattern match are observed with its kind; what they say is fixed, so all edges to mentions are one term at the repeat.
Loopy sum-product with damping runs over all units of many documents at once until the messages of a document
settle; units whose marginal for a kind reaches ``threshold`` are reported in addition.

Weights come from a bounded sample of documents (``sample_docs``) whose units are labelled by the patterns: node
weights by softmax regression without the features that restate a pattern, edge potentials from the
frequencies of label pairs over chain and skip edges, each factor trained by itself (piecewise training).

Defined cases: a null or empty text has no span and the digest of the empty string; without any unit in the sample
nothing is added; repeated rows get equal results; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import bisect
import hashlib
import re
import zlib
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sharebatch.llm.arrow import slices
from sharebatch.llm.common import documents

KINDS = ("email", "ip", "card", "phone")
LABELS = ("other", *KINDS)
SAMPLE_DOCS = 4000
THRESHOLD = 0.9
MIN_DIGITS = 7
SIMILAR_DIGITS = 8
CHAIN_GAP = 40
#: Messages have settled when none changes by more; damping grows where a document takes far more rounds than it has units.
SETTLED = 1e-4
#: Log odds, beside what is learned, that repeats of a unit have one label.
REPEAT = 8.0
#: Most that a unit's own features say for "other": patterns miss things, so their silence is weak evidence.
SILENCE = 3.0
DIMENSION = 1 << 12

#: The patterns of the base kinds.
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL_END = re.compile(r"[A-Za-z0-9._%+-]*\Z")
#: A match takes all digits of a run, so the next one starts with a run; nothing is tried twice.
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_LOCAL = frozenset("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789._%+-")

_BLANK = "\x20\t\n\x0b\x0c\r"
_NUMBER = re.compile(r"\+?\(?[0-9](?:[\x20().-]{0,2}[0-9])*")
_DIGIT = re.compile(r"[0-9]")
_NOT_DIGIT = re.compile(r"[^0-9]+")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = 2 * d - 9 if d > 4 else 2 * d
        total += d
    return total % 10 == 0


def _octet(digits: str) -> bool:
    digits = digits.lstrip("0") or "0"
    return len(digits) <= 3 and int(digits) <= 255


def emails(text: str) -> list[tuple[int, int]]:
    """The match of an at sign starts with the run of local characters before it, back to the last match."""
    found, last = [], 0
    at = text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in _LOCAL:
            start -= 1
        domain = _DOMAIN.match(text, at + 1) if start < at else None
        if domain:
            last = domain.end()
            found.append((start, last))
        at = text.find("@", max(at + 1, last))
    return found


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind from 1, end) in the order of start and kind."""
    found = [(s, 1, e) for s, e in emails(text)]
    if _DIGIT.search(text):
        for m in _IP.finditer(text):
            if all(_octet(p) for p in m.group().split(".")):
                found.append((m.start(), 2, m.end()))
        for m in _CARD.finditer(text):
            digits = _NOT_DIGIT.sub("", m.group())
            if 14 <= len(digits) <= 19 and luhn(digits):
                found.append((m.start(), 3, m.end()))
        if "+" in text:
            for m in _PHONE.finditer(text):
                if 10 <= len(_NOT_DIGIT.sub("", m.group())) <= 15:
                    found.append((m.start(), 4, m.end()))
    return sorted(found)


class Unit(NamedTuple):
    start: int
    end: int
    label: int  # kind of the pattern match it lies in, else 0
    key: str  # what repeats share, or ""
    features: tuple[int, ...]


def _shape(s: str) -> str:
    return re.sub(r"(.)\1+", r"\1\1", re.sub(r"[A-Za-z]", "a", _DIGIT.sub("9", s)))


def units(text: str, spans: list[tuple[int, int, int]]) -> list[Unit]:
    found: list[tuple[int, int, str, str]] = []
    at = text.find("@")
    while at >= 0:
        start, end = at, at + 1
        while start > 0 and text[start - 1] not in _BLANK:
            start -= 1
        while end < len(text) and text[end] not in _BLANK:
            end += 1
        token = text[start:end]
        inner = token.strip(".,;:!?<>()[]{}\"'")
        if inner and "@" in inner.strip("@"):
            start += token.find(inner)
            found.append((start, start + len(inner), inner.lower(), inner))
        at = text.find("@", end)
    starts, ends = [x[0] for x in found], [x[1] for x in found]  # in order, apart
    numbers: list[tuple[int, int, str, str]] = []
    if _DIGIT.search(text):
        for m in _NUMBER.finditer(text):
            digits = _NOT_DIGIT.sub("", m.group())
            inside = bisect.bisect_right(starts, m.start()) - 1
            if len(digits) >= MIN_DIGITS and (inside < 0 or ends[inside] <= m.start()):
                numbers.append((m.start(), m.end(), digits[-SIMILAR_DIGITS:] if len(digits) >= SIMILAR_DIGITS else digits, m.group()))
    found = sorted(found + numbers)
    out, i = [], 0
    for start, end, key, surface in found:
        while i < len(spans) and spans[i][2] <= start:
            i += 1
        label = next((k for s, k, e in spans[i : i + 4] if s < end and start < e), 0)
        n = sum(c.isdigit() for c in surface)
        before = text[max(0, start - 30) : start].split()
        after = text[end : end + 30].split()
        names = (
            "bias",
            f"shape {_shape(surface)}",
            f"digits {min(n, 20)}",
            f"dots {min(surface.count('.'), 4)} dashes {min(surface.count('-'), 4)}",
            f"at {'@' in surface} groups {len(_NOT_DIGIT.split(surface))}",
            f"before {before[-1].lower() if before else ''}",
            f"after {after[0].lower() if after else ''}",
        )
        out.append(Unit(start, end, label, key, tuple(zlib.crc32(x.encode()) % DIMENSION for x in names)))
    return out


class SkipChainField:
    def __init__(self):
        k = len(LABELS)
        self.weights = np.zeros((DIMENSION, k))
        self.weights[zlib.crc32(b"bias") % DIMENSION, 0] = 6.0  # untrained, everything is "other"
        self.chain = np.zeros((k, k))
        self.skip = np.zeros((k, k))

    @staticmethod
    def edges(docs: list[list[Unit]]) -> tuple[np.ndarray, np.ndarray, int]:
        """Pairs of node numbers along chains and along repeats."""
        chain, skip, base = [], [], 0
        for row in docs:
            last: dict[str, int] = {}
            for i, unit in enumerate(row):
                if i and unit.start - row[i - 1].end <= CHAIN_GAP:
                    chain.append((base + i - 1, base + i))
                if unit.key in last:
                    skip.append((base + last[unit.key], base + i))
                last[unit.key] = i
            base += len(row)
        return np.array(chain, np.int64).reshape(-1, 2), np.array(skip, np.int64).reshape(-1, 2), base

    def train(self, docs: list[list[Unit]], epochs: int = 60, rate: float = 0.5) -> None:
        chain, skip, n = self.edges(docs)
        if not n:
            return
        x = np.array([u.features for row in docs for u in row])
        y = np.array([u.label for row in docs for u in row])
        k = len(LABELS)
        truth = np.eye(k)[y]
        squares = np.full(self.weights.shape, 1e-3)
        for _ in range(epochs):
            p = _softmax(self.weights[x].sum(1))
            g = np.zeros_like(self.weights)
            for j in range(x.shape[1]):
                np.add.at(g, x[:, j], truth - p)
            g -= 0.05 * self.weights
            squares += g**2
            self.weights += rate * g / np.sqrt(squares)
        share = (truth.sum(0) + 1) / (n + k)
        for name, pairs in (("chain", chain), ("skip", skip)):
            counts = np.full((k, k), 0.2)
            np.add.at(counts, (y[pairs[:, 0]], y[pairs[:, 1]]), 1)
            counts = counts + counts.T
            joint = counts / counts.sum()
            # log odds against independent labels; too few pairs say little
            strength = len(pairs) / (len(pairs) + 10.0)
            setattr(self, name, strength * np.clip(np.log(joint / np.outer(share, share)), -3, 3))
        # a repeat is the same thing: its label is at least favoured
        self.skip = np.maximum(self.skip, 0) * np.eye(k) + np.minimum(self.skip, 0) * (1 - np.eye(k))
        self.skip += REPEAT * np.eye(k)

    def mentions(self, docs: list[list[Unit]]) -> tuple[np.ndarray, np.ndarray]:
        """Scores that the recognised mentions of its key give to each unit, and which units have such mentions."""
        n, k = sum(map(len, docs)), len(LABELS)
        given, known = np.zeros((n, k)), np.zeros(n, bool)
        base = 0
        for row in docs:
            counts: dict[str, np.ndarray] = {}
            for unit in row:
                if unit.label:
                    counts.setdefault(unit.key, np.zeros(k))[unit.label] += 1
            for i, unit in enumerate(row):
                if unit.key in counts:
                    known[base + i] = True
                    if not unit.label:
                        given[base + i] = counts[unit.key] @ self.skip
            base += len(row)
        return given, known

    def marginals(self, docs: list[list[Unit]], rounds: int | None = None, damping: float = 0.3) -> np.ndarray:
        """Loopy sum-product over the units of all documents at once, until messages settle or for ``rounds`` at most."""
        chain, skip, n = self.edges(docs)
        k = len(LABELS)
        if not n:
            return np.zeros((0, k))
        x = np.array([u.features for row in docs for u in row])
        y = np.array([u.label for row in docs for u in row])
        node = self.weights[x].sum(1)
        node[:, 0] = np.minimum(node[:, 0], node[:, 1:].max(1) + SILENCE)
        given, known = self.mentions(docs)
        skip = skip[~known[skip[:, 0]]]
        free = y == 0
        seen = np.where(free[:, None], node - node.max(1, keepdims=True) + given, np.where(np.eye(k)[y] > 0, 0.0, -30.0))
        source = np.concatenate([chain[:, 0], skip[:, 0], chain[:, 1], skip[:, 1]])
        target = np.concatenate([chain[:, 1], skip[:, 1], chain[:, 0], skip[:, 0]])
        half = len(source) // 2
        back = np.concatenate([np.arange(half, 2 * half), np.arange(half)])
        forth = np.concatenate([np.repeat(self.chain[None], len(chain), 0), np.repeat(self.skip[None], len(skip), 0)])
        table = np.exp(np.concatenate([forth, forth.transpose(0, 2, 1)]))
        message = np.zeros((len(source), k))
        belief = seen.copy()
        sizes = np.array([len(row) for row in docs])
        doc = np.repeat(np.arange(len(docs)), sizes)[source]  # of each edge
        live = np.flatnonzero(free[target])  # an observed unit hears nothing
        done = 0
        while len(live) and (rounds is None or done < rounds):
            out = belief[source[live]] - message[back[live]]
            out -= out.max(1, keepdims=True)
            fresh = np.log(np.einsum("ei,eij->ej", np.exp(out), table[live]) + 1e-30)
            fresh -= fresh.max(1, keepdims=True)
            # loops that swing come to rest under more and more damping
            kept = 1 - (1 - damping) * 0.5 ** (np.maximum(done - 2 * sizes[doc[live]] - 100, 0) / 50)
            fresh = kept[:, None] * message[live] + (1 - kept[:, None]) * fresh
            change = fresh - message[live]
            message[live] = fresh
            np.add.at(belief, target[live], change)
            moved = np.zeros(len(docs), bool)
            moved[doc[live[np.abs(change).max(1) > SETTLED]]] = True
            live = live[moved[doc[live]]]
            done += 1
        return _softmax(belief)


def _softmax(s: np.ndarray) -> np.ndarray:
    e = np.exp(s - s.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


def _sample_units(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        rows = []
        for text in batch.column("text").to_pylist():
            found = units(text or "", base_spans(text or ""))
            if found:
                rows.append([{"s": u.start, "e": u.end, "y": u.label, "k": u.key, "x": list(u.features)} for u in found])
        kind = pa.list_(pa.struct([("s", pa.int64()), ("e", pa.int64()), ("y", pa.int64()), ("k", pa.string()), ("x", pa.list_(pa.int64()))]))
        yield pa.RecordBatch.from_arrays([pa.array(rows, kind)], ["units"])


def fit(docs: DataFrame, id_col: str, text_col: str, sample_docs: int = SAMPLE_DOCS) -> SkipChainField:
    field = SkipChainField()
    rows = docs.where(F.col(text_col).rlike("[0-9@]"))
    n = rows.count()
    if n:
        share = F.xxhash64(F.col(id_col), F.lit(13)).bitwiseAND(F.lit((1 << 30) - 1)) / F.lit(float(1 << 30))
        picked = rows.where(share < min(1.0, sample_docs / n)).select(F.col(text_col).alias("text"))
        kind = "units array<struct<s:long,e:long,y:long,k:string,x:array<long>>>"
        found = picked.mapInArrow(_sample_units, kind).collect()  # about `sample_docs` rows
        field.train(sorted([Unit(u["s"], u["e"], u["y"], u["k"], tuple(u["x"])) for u in r["units"]] for r in found))
    return field


def _written(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{LABELS[k]}:{s}:{e}" for s, k, e in spans)


def _tag(shared, threshold: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        field = shared.value
        for batch in slices(batches, 2048):
            base, rows = [], []
            for text in batch.column("text").to_pylist():
                text = text or ""
                spans = base_spans(text)
                base.append(spans)
                rows.append(units(text, spans))
            marginal = field.marginals(rows)
            every, at = [], 0
            for spans, row in zip(base, rows, strict=True):
                more = []
                for i, unit in enumerate(row):
                    p = marginal[at + i]
                    label = int(p[1:].argmax()) + 1
                    if not unit.label and p[label] >= threshold:
                        more.append((unit.start, label, unit.end))
                at += len(row)
                every.append(sorted(spans + more) if more else spans)
            counts = [pa.array([sum(k == kind for _, k, _ in spans) for spans in base], pa.int64()) for kind in range(1, 5)]
            digest = pa.array([hashlib.sha256(_written(spans).encode()).hexdigest() for spans in base])
            names = ["doc_id", *[f"n_{k}" for k in KINDS], "base_sha256", "spans"]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *counts, digest, pa.array([_written(s) for s in every])], names)

    return run


def find_personal_data(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", sample_docs: int = SAMPLE_DOCS, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans) for every row."""
    shared = docs.sparkSession.sparkContext.broadcast(fit(docs, id_col, text_col, sample_docs))  # weights of fixed size
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    kinds = ", ".join(f"n_{k} long" for k in KINDS)
    return rows.mapInArrow(_tag(shared, threshold), f"doc_id {dict(rows.dtypes)['doc_id']}, {kinds}, base_sha256 string, spans string")


def op6_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_personal_data(documents(spark, sf_dir))
