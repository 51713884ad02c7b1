"""Best-fit packing after a Martello-Toth style dominance reduction.

Documents become pieces of at most ``capacity`` tokens.  How pieces are packed depends on their lengths alone, so
the problem is solved on the histogram of lengths, which has at most ``capacity`` rows whatever the input:

1. reduction: a length that fills a sequence, that fits with nothing left, or that has a partner (or two) which
   dominates every other filling, is fixed with it, as often as the counts allow, and leaves the instance;
2. best fit decreasing on what remains, many equal pieces at a time.

The outcome is a list of ``blocks``: how many sequences take how many pieces of a length at what offset.  A piece
finds its block by its rank among the pieces of its length, from a distributed numbering.

Defined cases: a null or empty text is one piece that holds the end mark alone; rows that repeat a doc_id are packed
row by row; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import bisect
import functools
import os
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sharebatch.llm.arrow import claim, slices_of_bytes
from sharebatch.llm.common import documents, materialise, number_rows

CAPACITY = 4096
END_ID = 1
TOKENIZER = "word_bpe_49k.json"
#: Chunks and words whose ids a worker remembers.
REMEMBERED = 350_000
#: How the vocabulary's splitter cuts words, its order included.
_PIECES = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}|[^\s\p{L}\p{N}]+")
#: Printable ASCII and Latin letters that normalisation leaves alone and that have a lower case of one character.
_PLAIN = re.compile(r"[\x21-\x7e\u00a1-\u012f\u0131-\u017f]+")
#: Texts with an apostrophe, a special token or characters beyond the plain ones are cut at white space only.
_NOT_SIMPLE = r"['<]|[^\t\n\x0b\f\r\x20-\x7e\x{a1}-\x{12f}\x{131}-\x{17f}]"
_NOT_LETTERS = r"([^\t\n\x0b\f\r\x20\p{L}]+)"


def default_tokenizer() -> str:
    from sharebatch import _tokenizer_assets

    return _tokenizer_assets.path(TOKENIZER)


class ChunkEncoder:
    """Ids of texts, as the tokenizer gives them, by remembered chunks.

    The tokenizer drops white space and never joins across it, so a text's ids are those of its chunks between
    white space.  A chunk of Latin letters and ASCII signs is cut into words here and the unknown words of a whole
    batch are encoded in one call; every other chunk goes to the tokenizer as it is.  The tokenizer knows no upper
    case, so A-Z are lowered first, but for texts that may hold a special token.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        for token, number in vocabulary.items():
            self.ends[number] = token.endswith("</w>")
        self.chunks: dict[str, bytes] = {}

    def _learn_words(self, words: list[str]) -> None:
        """Every word's last token carries the mark of a word's end."""
        ids = np.array(self.tokenizer.encode_batch_fast([" ".join(words)], add_special_tokens=False)[0].ids, "<u4")
        stops = 4 * (np.flatnonzero(self.ends[ids]) + 1)
        if len(stops) == len(words):
            raw, start = ids.tobytes(), 0
            for word, stop in zip(words, stops.tolist(), strict=True):
                self.chunks[word] = raw[start:stop]
                start = stop
        else:
            for word, found in zip(words, self.tokenizer.encode_batch_fast(words, add_special_tokens=False), strict=True):
                self.chunks[word] = np.array(found.ids, "<u4").tobytes()

    def learn(self, new: list[str]) -> None:
        alone, plain, other = {}, {}, []
        for chunk in new:
            if not _PLAIN.fullmatch(chunk) or "<|" in chunk:
                other.append(chunk)
            elif chunk.isalpha():
                alone[chunk] = chunk.lower()
            else:
                plain[chunk] = _PIECES.findall(chunk.lower())
        chunks = self.chunks
        unknown = {w for w in alone.values() if w not in chunks}
        unknown.update(w for words in plain.values() for w in words if w not in chunks)
        unknown = list(unknown)
        for at in range(0, len(unknown), 20_000):
            self._learn_words(unknown[at : at + 20_000])
        for chunk, word in alone.items():
            if chunk != word:
                chunks[chunk] = chunks[word]
        for chunk, words in plain.items():
            chunks[chunk] = b"".join([chunks[w] for w in words])
        for at in range(0, len(other), 5_000):
            part = other[at : at + 5_000]
            for chunk, ids in zip(part, self.tokenizer.encode_batch_fast(part, add_special_tokens=False), strict=True):
                chunks[chunk] = np.array(ids.ids, "<u4").tobytes()

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts, one after another, and the end of each text's ids."""
        texts = pc.fill_null(texts, "")
        lowered = pc.if_else(pc.match_substring(texts, "<|"), texts, pc.ascii_lower(texts))
        # runs of letters stand alone in such texts, which leaves far fewer distinct chunks
        simple = pc.invert(pc.match_substring_regex(texts, _NOT_SIMPLE))
        chunks = pc.ascii_split_whitespace(pc.if_else(simple, pc.replace_substring_regex(lowered, _NOT_LETTERS, r" \1 "), lowered))
        coded = pc.list_flatten(chunks).dictionary_encode()
        if len(self.chunks) > REMEMBERED:
            self.chunks.clear()
        get = self.chunks.get
        distinct = coded.dictionary.to_pylist()
        found = list(map(get, distinct))
        if None in found:
            new = [i for i, ids in enumerate(found) if ids is None]
            self.learn([distinct[i] for i in new])
            for i in new:
                found[i] = self.chunks[distinct[i]]
        sizes = np.fromiter(map(len, found), np.int64, len(found)) // 4
        starts = np.cumsum(sizes) - sizes
        which = coded.indices.to_numpy(zero_copy_only=False)
        n = sizes[which]
        ends = np.cumsum(n)
        pool = np.frombuffer(b"".join(found), "<u4")
        ids = pool[np.repeat(starts[which] - (ends - n), n) + np.arange(n.sum())]
        last = np.cumsum(pc.list_value_length(chunks).to_numpy(zero_copy_only=False))
        return ids, np.concatenate([[0], ends])[last]


@functools.lru_cache(maxsize=2)
def _encoder(path: str) -> ChunkEncoder:
    return ChunkEncoder(path)


def _cut(path: str, capacity: int):
    end = np.array([END_ID], "<u4")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("packing", _encoder.cache_clear)
        encoder = _encoder(path)
        for batch in slices_of_bytes(batches, "text"):
            ids, ends = encoder.encode(batch.column("text"))
            of, piece, start, length, crc = [], [], [], [], []
            first = 0
            for row, stop in enumerate(ends.tolist()):
                own = np.concatenate([ids[first:stop], end])
                first = stop
                for i, at in enumerate(range(0, len(own), capacity)):
                    part = own[at : at + capacity]
                    of.append(row)
                    piece.append(i)
                    start.append(at)
                    length.append(len(part))
                    crc.append(zlib.crc32(part))
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id").take(pa.array(of, pa.int64())), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())],
                ["doc_id", "piece", "start", "length", "ids_crc32"],
            )

    return run


class Lengths:
    """Counts by length, with the largest length up to a bound."""

    def __init__(self, counts: dict[int, int]):
        self.counts = {k: v for k, v in counts.items() if v > 0}
        self.order = sorted(self.counts)

    def take(self, length: int, n: int) -> None:
        self.counts[length] -= n
        if not self.counts[length]:
            del self.counts[length]
            self.order.pop(bisect.bisect_left(self.order, length))

    def largest(self, bound: int) -> int | None:
        at = bisect.bisect_right(self.order, bound)
        return self.order[at - 1] if at else None

    def smallest(self, n: int) -> list[int]:
        """The n smallest pieces' lengths, repeats included."""
        found: list[int] = []
        for length in self.order:
            found += [length] * min(self.counts[length], n - len(found))
            if len(found) == n:
                break
        return found


def dominating(lengths: Lengths, j: int, capacity: int) -> tuple[int, ...] | None:
    """Partners that, with j, are at least as good as any other filling of j's sequence; None if not proven.

    ``lengths`` is the instance without this j.  A filling is replaced by exchange: its pieces move to where the
    dominating partners lay.
    """
    room = capacity - j
    best = lengths.largest(room)
    if best is None:
        return ()  # nothing fits
    if best == room:
        return (best,)  # whatever else fills the room fits where this partner lay
    low = lengths.smallest(3)
    if len(low) < 2 or low[0] + low[1] > room:
        return (best,)  # only one further piece fits, the largest is the best
    if len(low) == 3 and sum(low) <= room:
        return None
    # at most two fit: a pair dominates if no feasible pair or single exceeds it part by part
    first = second = 0
    for c in lengths.order:
        if c > room:
            break
        lengths.counts[c] -= 1
        d = lengths.largest(min(c, room - c)) if room > c else None
        while d is not None and lengths.counts[d] == 0:
            d = lengths.largest(d - 1)
        lengths.counts[c] += 1
        if d is not None:
            first, second = max(first, c), max(second, d)
    if first == best and first + second <= room and second:
        if first != second or lengths.counts[first] > 1:
            return (first, second)
    return None


def solve(counts: dict[int, int], capacity: int) -> tuple[list[tuple[int, int, tuple[tuple[int, int], ...]]], int]:
    """Patterns (first sequence, number of sequences, ((length, pieces), ...)) and the number of sequences.

    At most a few patterns for each length: their number is bounded by the capacity, not by the input.
    """
    lengths, done, used = Lengths(dict(counts)), [], 0

    def fix(pattern: list[int], times: int) -> None:
        nonlocal used
        shape = tuple((k, pattern.count(k)) for k in dict.fromkeys(pattern))
        done.append((used, times, shape))
        used += times

    for j in sorted(lengths.counts, reverse=True):
        while lengths.counts.get(j):
            lengths.take(j, 1)
            partners = dominating(lengths, j, capacity)
            if partners is None:
                lengths.counts[j] = lengths.counts.get(j, 0) + 1
                if j not in lengths.order:
                    bisect.insort(lengths.order, j)
                break
            pattern = [j, *partners]
            # a full sequence, or a lone piece, repeats while the counts last; otherwise one at a time
            left = dict(lengths.counts)
            left[j] = left.get(j, 0) + 1
            times = 1
            if sum(pattern) == capacity or not partners:
                times = min(left[k] // pattern.count(k) for k in set(pattern))
            elif len(partners) == 1:
                times = max(1, min(left[k] // pattern.count(k) for k in set(pattern)) - 2)
            for k in set(pattern):
                n = pattern.count(k) * times - (k == j)
                if n:
                    lengths.take(k, n)
            fix(pattern, times)

    # best fit decreasing: open sequences by room, each a list of [number, shape]
    rooms: dict[int, list[list]] = {}
    order: list[int] = []

    def put(room: int, n: int, shape: tuple) -> None:
        if room not in rooms:
            rooms[room] = []
            bisect.insort(order, room)
        rooms[room].append([n, shape])

    for length in sorted(lengths.counts, reverse=True):
        left = lengths.counts[length]
        while left:
            at = bisect.bisect_left(order, length)
            if at == len(order):
                per = min(capacity // length, left)
                n = left // per
                put(capacity - per * length, n, ((length, per),))
                left -= n * per
                continue
            room = order[at]
            group = rooms[room][-1]
            per = min(room // length, left)
            n = min(group[0], left // per)
            group[0] -= n
            if not group[0]:
                rooms[room].pop()
                if not rooms[room]:
                    del rooms[room]
                    order.pop(at)
            put(room - per * length, n, (*group[1], (length, per)))
            left -= n * per
    for groups in rooms.values():
        for n, shape in groups:
            done.append((used, n, shape))
            used += n
    return done, used


def blocks(counts: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, first sequence, pieces per sequence, offset), by length and rank."""
    taken: dict[int, int] = {}
    out = []
    for first, times, shape in solve(counts, capacity)[0]:
        offset = 0
        for length, per in shape:
            rank = taken.get(length, 0)
            out.append((length, rank, first, per, offset))
            taken[length] = rank + per * times
            offset += per * length
    return sorted(out)


def _place(shared):
    """Rows of (length, rank) -> sequence and offset."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, starts = shared.value
        span = 1 << 48
        keys = table[:, 0] * span + table[:, 1]
        for batch in batches:
            length = batch.column("length").to_numpy()
            rank = batch.column("row_no").to_numpy() - starts[length]
            at = np.searchsorted(keys, length * span + rank, side="right") - 1
            within = rank - table[at, 1]
            per = table[at, 3]
            names = ["doc_id", "piece", "start", "length", "ids_crc32"]
            yield pa.RecordBatch.from_arrays(
                [batch.column(n) for n in names] + [pa.array(table[at, 2] + within // per), pa.array(table[at, 4] + (within % per) * length)],
                [*names, "sequence_id", "offset"],
            )

    return run


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, tokenizer: str | None = None) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset) for every piece."""
    spark = docs.sparkSession
    wanted = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    kind = dict(wanted.dtypes)["doc_id"]
    schema = f"doc_id {kind}, piece int, start long, length long, ids_crc32 long"
    pieces = materialise(wanted.mapInArrow(_cut(tokenizer or default_tokenizer(), capacity), schema), "pieces")
    numbered, _ = number_rows(pieces, ["length", "doc_id", "piece", "ids_crc32"], "packed")
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most `capacity` rows
    starts = np.zeros(capacity + 2, np.int64)
    for length, n in histogram.items():
        starts[length + 1 :] += n
    table = np.array(blocks(histogram, capacity), np.int64).reshape(-1, 5)
    shared = spark.sparkContext.broadcast((table, starts))  # bounded by the capacity
    return numbered.mapInArrow(_place(shared), schema + ", sequence_id long, offset long")


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(documents(spark, sf_dir))
