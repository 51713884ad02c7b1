"""Language of words and documents by a linear-chain conditional random field.

Every word (a run of letters, in lower case; one of more than ``LONGEST`` letters makes several words) has affix, character n-gram and lexicon features, hashed into one weight
table; learned transitions connect neighbouring words.  Forward-backward gives each word's label marginals, so text
that changes language inside a document is labelled word by word; the document's answer is the label with the
largest mean marginal, which is its score.

Training takes a bounded sample of labelled documents (``sample_docs`` in all, spread over the labels; at most
``words_per_doc`` words of each, in stretches from all over the text), and joins pieces of different documents into sequences, so that transitions see
changes of language.  Inference reads whole texts of all rows.  Long texts are cut into blocks whose transfer matrices are
chained, which gives exactly the forward-backward of the whole text in memory that does not grow with it.

Defined cases: a null text and a text without a letter are ``und`` with score 0, as is everything if no row is
labelled; repeated rows get equal answers; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import functools
import itertools
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sharebatch.llm.arrow import claim
from sharebatch.llm.common import documents

SAMPLE_DOCS = 4000
WORDS_PER_DOC = 200
#: Words of a training sequence.
STRETCH = 24
#: Letters of a word; where text has no blanks, a run is cut into consecutive words of that many.
LONGEST = 40
DIMENSION = 1 << 17
BLOCK = 128
#: Words labelled at once, and words whose emissions a worker remembers.
WORDS_AT_ONCE = 400_000
REMEMBERED = 600_000
_LETTERS = re.compile(r"[^\W\d_]+")


def words_of(text: str) -> list[str]:
    """Runs of letters; other word characters, as in a superscript, part them."""
    runs = _LETTERS.findall(text.lower())
    if not all(map(str.isalpha, runs)):
        runs = ["".join(part) for run in runs for letters, part in itertools.groupby(run, str.isalpha) if letters]
    if all(len(w) <= LONGEST for w in runs):
        return runs
    return [w[i : i + LONGEST] for w in runs for i in range(0, len(w), LONGEST)]


def spread(words: list[str], most: int) -> list[str]:
    """At most ``most`` words, in stretches of equal distance from the first words to the last."""
    if len(words) <= most:
        return words
    size = min(STRETCH, most)
    n = most // size if size else 0
    room = len(words) - size
    starts = [room * i // (n - 1) for i in range(n)] if n > 1 else [room // 2] * n
    return [w for at in starts for w in words[at : at + size]]


class _Hashes(dict):
    """Feature text -> place in the weight table, computed once."""

    def __missing__(self, feature: str) -> int:
        place = self[feature] = zlib.crc32(feature.encode()) & (DIMENSION - 1)
        return place


_SHORT = _Hashes()


def features(word: str) -> list[int]:
    """Hashed lexicon, prefix, suffix and n-gram features."""
    if len(_SHORT) > 500_000:
        _SHORT.clear()
    marked = f"^{word}$"
    found = {marked[i : i + n] for n in (1, 2, 3) for i in range(len(marked) - n + 1)}
    for n in range(1, min(len(word), 4) + 1):
        found.add("<" + word[:n])
        found.add(">" + word[-n:])
    out = [_SHORT[x] for x in found]
    out.append(zlib.crc32(f"={word}".encode()) & (DIMENSION - 1))
    out.sort()  # sums of floats must not depend on the order of a set
    return out


class ChainField:
    """Weights of the field and its inference."""

    def __init__(self, labels: list[str], dimension: int = DIMENSION):
        k = len(labels)
        self.labels = labels
        self.weights = np.zeros((dimension, k), np.float32)
        self.moves = np.zeros((k, k), np.float32)
        self.first = np.zeros(k, np.float32)

    def scores(self, words: list[str]) -> np.ndarray:
        """Emission scores of distinct words."""
        lists = [features(w) for w in words]
        if not lists:
            return np.zeros((0, len(self.labels)), np.float32)
        starts = np.cumsum([0] + [len(x) for x in lists[:-1]])
        return np.add.reduceat(self.weights[np.concatenate([np.array(x) for x in lists])], starts, axis=0)

    def train(self, sequences: list[tuple[list[str], list[int]]], epochs: int = 4, size: int = 256, rate: float = 0.15, decay: float = 1e-6) -> None:
        """Adaptive gradient ascent on the conditional likelihood; all sequences have the same length."""
        vocabulary = {w: i for i, w in enumerate(sorted({w for ws, _ in sequences for w in ws}))}
        lists = [np.array(features(w)) for w in vocabulary]
        x = np.array([[vocabulary[w] for w in ws] for ws, _ in sequences])
        y = np.array([ys for _, ys in sequences])
        k, d = len(self.labels), len(self.weights)
        squares = [np.full(p.shape, 1e-3, np.float32) for p in (self.weights, self.moves, self.first)]
        random = np.random.default_rng(5)
        for _ in range(epochs):
            order = random.permutation(len(x))
            for at in range(0, len(order), size):
                pick = order[at : at + size]
                xb, yb = x[pick], y[pick]
                ids, place = np.unique(xb, return_inverse=True)
                flat = np.concatenate([lists[i] for i in ids])
                counts = np.array([len(lists[i]) for i in ids])
                emit = np.add.reduceat(self.weights[flat], np.cumsum(counts) - counts, axis=0)[place.reshape(xb.shape)]
                node, edge = self._expect(emit)
                truth = np.eye(k, dtype=np.float32)[yb]
                per_word = np.zeros((len(ids), k), np.float32)
                np.add.at(per_word, place.ravel(), (truth - node).reshape(-1, k))
                spread = np.repeat(per_word, counts, axis=0)
                g = np.stack([np.bincount(flat, spread[:, j], d) for j in range(k)], 1).astype(np.float32) - decay * self.weights
                seen = np.zeros((k, k), np.float32)
                np.add.at(seen, (yb[:, :-1].ravel(), yb[:, 1:].ravel()), 1)
                gradients = (g, seen - edge, (truth[:, 0] - node[:, 0]).sum(0))
                for p, square, gradient in zip((self.weights, self.moves, self.first), squares, gradients, strict=True):
                    square += gradient**2
                    p += rate * gradient / np.sqrt(square)

    def _expect(self, emit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Node marginals and the sum of edge marginals of equally long sequences."""
        n, length, k = emit.shape
        e = np.exp(emit - emit.max(2, keepdims=True))
        a = np.exp(self.moves)
        forward = np.empty_like(e)
        forward[:, 0] = np.exp(self.first) * e[:, 0]
        forward[:, 0] /= forward[:, 0].sum(1, keepdims=True)
        for t in range(1, length):
            forward[:, t] = (forward[:, t - 1] @ a) * e[:, t]
            forward[:, t] /= forward[:, t].sum(1, keepdims=True)
        backward = np.ones((n, k), np.float32)
        node = np.empty_like(e)
        node[:, -1] = forward[:, -1]
        edges = np.zeros((k, k), np.float32)
        for t in range(length - 2, -1, -1):
            ahead = e[:, t + 1] * backward
            joint = forward[:, t, :, None] * a * ahead[:, None, :]
            joint /= joint.sum((1, 2), keepdims=True)
            edges += joint.sum(0)
            node[:, t] = joint.sum(2)
            backward = ahead @ a.T
            backward /= backward.sum(1, keepdims=True)
        return node, edges

    def mean_marginals(self, emit: np.ndarray, lengths: np.ndarray, block: int = BLOCK) -> np.ndarray:
        """Mean label marginals of texts of ``lengths`` words, whose emission scores follow one another in ``emit``."""
        k, texts = len(self.labels), len(lengths)
        e_all = np.exp(emit - emit.max(1, keepdims=True)).astype(np.float32)
        a = np.exp(self.moves - self.moves.max())
        blocks = -(-lengths // block)  # every text has a word
        first_block = np.cumsum(blocks) - blocks
        owner = np.repeat(np.arange(texts), blocks)
        number = np.arange(len(owner)) - first_block[owner]
        start = (np.cumsum(lengths) - lengths)[owner] + number * block
        size = np.minimum(lengths[owner] - number * block, block)
        inside = np.arange(block)[None, :] < size[:, None]
        e = np.ones((len(owner), block, k), np.float32)
        e[inside] = e_all
        lone = blocks[owner] == 1
        # transfer matrices of the blocks of long texts; the first word of a text takes `first` instead of a move
        entry = np.empty((len(owner), k), np.float32)
        leave = np.ones((len(owner), k), np.float32)
        many = np.flatnonzero(~lone)
        begin = np.exp(self.first - self.first.max())
        if len(many):
            moves = np.tile(np.eye(k, dtype=np.float32), (len(many), 1, 1))
            em, inm = e[many], inside[many]
            head = number[many] == 0
            for t in range(block):
                step = moves if t == 0 and head.all() else (moves.reshape(-1, k) @ a).reshape(moves.shape)
                if t == 0:
                    step = np.where(head[:, None, None], moves, step)
                step = step * em[:, t, None, :]
                step /= step.sum((1, 2), keepdims=True)
                moves = np.where(inm[:, t, None, None], step, moves)
            where = np.full(len(owner), -1)
            where[many] = np.arange(len(many))
            longest = int(blocks.max())
            state = np.tile(begin, (texts, 1))
            for i in range(longest):
                now = np.flatnonzero((blocks > i) & (blocks > 1))
                at = first_block[now] + i
                entry[at] = state[now]
                state[now] = np.einsum("ni,nij->nj", state[now], moves[where[at]])
                state[now] /= state[now].sum(1, keepdims=True)
            state = np.ones((texts, k), np.float32)
            for i in range(longest - 1, -1, -1):
                now = np.flatnonzero((blocks > i) & (blocks > 1))
                at = first_block[now] + i
                leave[at] = state[now]
                state[now] = np.einsum("nij,nj->ni", moves[where[at]], state[now])
                state[now] /= state[now].sum(1, keepdims=True)
        entry[lone] = begin
        forward = np.empty_like(e)
        state = entry
        for t in range(block):
            step = state @ a
            if t == 0:
                step = np.where((number == 0)[:, None], state, step)
            step = step * e[:, t]
            step /= step.sum(1, keepdims=True)
            state = np.where(inside[:, t, None], step, state)
            forward[:, t] = state
        total = np.zeros((len(owner), k), np.float64)
        state = leave
        for t in range(block - 1, -1, -1):
            here = forward[:, t] * state
            here /= here.sum(1, keepdims=True)
            total += np.where(inside[:, t, None], here, 0)
            # the message to the word before: through this word's emission and the move into it
            step = (e[:, t] * state) @ a.T
            step /= step.sum(1, keepdims=True)
            state = np.where(inside[:, t, None], step, state)
        summed = np.zeros((texts, k))
        np.add.at(summed, owner, total)
        return summed / lengths[:, None]


def training_sequences(rows: list[tuple[list[str], int]], length: int = STRETCH, seed: int = 3) -> list[tuple[list[str], list[int]]]:
    """Sequences of one text, or of a piece of one followed by a piece of another."""
    random = np.random.default_rng(seed)
    pieces = [(words[i : i + length], label) for words, label in rows for i in range(0, len(words) - length + 1, length)]
    out = []
    for words, label in pieces:
        if random.random() < 0.5:
            out.append((words, [label] * length))
        else:
            cut = int(random.integers(2, length - 1))
            other, theirs = pieces[int(random.integers(len(pieces)))]
            out.append((words[:cut] + other[cut:], [label] * cut + [theirs] * (length - cut)))
    short = [(words, label) for words, label in rows if 0 < len(words) < length]
    for words, label in short:  # a short text is repeated to full length
        out.append(((words * (length // len(words) + 1))[:length], [label] * length))
    return out


def held_out(id_col: str) -> Column:
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0


def _sample_words(words_per_doc: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            kept = [" ".join(spread(words_of(t or ""), words_per_doc)) for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("lang"), pa.array(kept)], ["lang", "words"])

    return run


def fit(docs: DataFrame, id_col: str, text_col: str, lang_col: str, sample_docs: int = SAMPLE_DOCS, words_per_doc: int = WORDS_PER_DOC) -> ChainField | None:
    """Train on a sample of the rows that are not held out."""
    labelled = docs.where(F.coalesce(~held_out(id_col), F.lit(True)) & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    counts = {r["lang"]: r["n"] for r in labelled.groupBy(F.col(lang_col).alias("lang")).agg(F.count("*").alias("n")).collect()}  # one row per language
    if not counts:
        return None
    each = max(sample_docs // len(counts), 20)
    share = F.xxhash64(F.col(id_col), F.lit(11)).bitwiseAND(F.lit((1 << 30) - 1)) / F.lit(float(1 << 30))
    take = F.create_map(*[x for lang, n in counts.items() for x in (F.lit(lang), F.lit(min(1.0, each / n)))])
    picked = labelled.where(share < take[F.col(lang_col)]).select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text"))
    rows = picked.mapInArrow(_sample_words(words_per_doc), "lang string, words string").collect()  # about `sample_docs` rows
    field = ChainField(sorted(counts))
    number = {lang: i for i, lang in enumerate(field.labels)}
    pairs = sorted((r["words"], number[r["lang"]]) for r in rows if r["words"])
    sequences = training_sequences([(w.split(" "), y) for w, y in pairs])
    if not sequences:
        return None
    field.train(sequences)
    return field


class _Emissions:
    """Remembered emission scores of words."""

    def __init__(self, field: ChainField):
        self.field = field
        self.clear()

    def clear(self) -> None:
        self.ids: dict[str, int] = {}
        self.rows = np.zeros((0, len(self.field.labels)), np.float32)

    def of(self, words: list[str]) -> np.ndarray:
        if len(self.ids) > REMEMBERED:
            self.clear()
        ids = self.ids
        new = [w for w in set(words) if w not in ids]
        if new:
            parts = [self.field.scores(new[i : i + 20_000]) for i in range(0, len(new), 20_000)]
            for w in new:
                ids[w] = len(ids)
            self.rows = np.concatenate([self.rows, *parts])
        return self.rows[np.fromiter((ids[w] for w in words), np.int64, len(words))]


@functools.lru_cache(maxsize=1)
def _emissions(key: int, shared) -> _Emissions:
    return _Emissions(shared.value)


def _forget() -> None:
    _emissions.cache_clear()
    _SHORT.clear()


def _predict(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("language", _forget)
        field = shared.value
        known = _emissions(id(field), shared) if field is not None else None
        for batch in batches:
            texts = batch.column("text")
            langs: list[str] = ["und"] * batch.num_rows
            scores = np.zeros(batch.num_rows)
            held: list[tuple[int, list[str]]] = []
            amount = 0

            def flush() -> None:
                lengths = np.array([len(w) for _, w in held])
                means = field.mean_marginals(known.of([w for _, ws in held for w in ws]), lengths)
                best = means.argmax(1)
                for (row, _), label, mean in zip(held, best.tolist(), means.tolist(), strict=True):
                    langs[row] = field.labels[label]
                    scores[row] = min(1.0, max(0.0, mean[label]))

            if field is not None:
                for row in range(batch.num_rows):
                    words = words_of(texts[row].as_py() or "")
                    if not words:
                        continue
                    held.append((row, words))
                    amount += len(words)
                    if amount >= WORDS_AT_ONCE:
                        flush()
                        held, amount = [], 0
                if held:
                    flush()
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("held_out"), pa.array(langs), pa.array(scores)], ["doc_id", "held_out", "lang_pred", "score"]
            )

    return run


def identify(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample_docs: int = SAMPLE_DOCS) -> DataFrame:
    """(doc_id, held_out, lang_pred, score) for every row."""
    field = fit(docs, id_col, text_col, lang_col, sample_docs)
    shared = docs.sparkSession.sparkContext.broadcast(field)  # a weight table of fixed size
    rows = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(held_out(id_col), F.lit(False)).alias("held_out"), F.col(text_col).alias("text"))
    kind = dict(rows.dtypes)["doc_id"]
    return rows.mapInArrow(_predict(shared), f"doc_id {kind}, held_out boolean, lang_pred string, score double")


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify(documents(spark, sf_dir))
