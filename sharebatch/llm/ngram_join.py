"""Exact Jaccard join of word n-gram sets by a partition of the hash universe.

Two sets of sizes x <= y reach the threshold only if their symmetric difference is at most H, which grows with x + y.
Sizes fall into bands; for a band
H is taken at the upper end and the hash universe cut into m = H + 1 + z segments, so by the pigeonhole
principle two linked sets agree in at least z + 1 whole segments.  Of these at most z are empty, z being what nearly no
set of the band exceeds, if one of the two has no more than z empty segments; such sets leave empty segments out, and
sets with more index theirs.  A set is thus indexed by one key for each filled segment, in its own band and in the
bands where a smaller partner may lie.

Allocation.  A key that more than ``hot`` sets share is too dear to be compared within (long shared passages).  A set
with hot keys in at most half of H + 1 segments spends its budget elsewhere: it is also indexed by the one-deletion
neighbourhoods of its other segments.  If two such sets share c hot keys, differ in e further segments that are hot for
one of them and leave out at most z empty ones, then 2c + e <= H + 1, so the H + 1 - c - e or more segments left hold
at most H - e differences and one of them holds at most one: the pair meets there.  A set with more hot keys keeps
them and is compared within.

Candidates become links in rounds.  First every set is verified against one set, the leader (a key's smallest) with
which it shares most keys, which is linear; what that links contracts into components.  Then, for keys that still hold
sets of different components, further leaders and at last all sets outside the key's largest component are verified
against the sets of other components.  Pairs inside a component need no check, so large groups of near copies stay cheap, yet
no link between different components is missed.  Before texts are fetched, sizes and a parity sketch
(1,024 bits, a lower bound of the symmetric difference) rule pairs out; the remaining ones are verified on the sets.

Sets are told apart by the number of their row.  No step brings all rows of a key into one task: keys are counted first,
and rows meet the counts by ``join_groups``, which leaves the rows of hot keys where they are.

Defined cases: null, empty and blank texts have no set and are linked with nothing; fewer words than ``width`` make
one shingle; equal sets are one class, found first; rows that share a doc_id are one node, whose links are those of all its
texts; a row with null doc_id is a node of its own and its component_id the smallest id linked with it, or null;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import bisect
import functools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from sharebatch.llm.arrow import claim, slices, slices_of_bytes, texts
from sharebatch.llm.common import LOWER, UPPER, documents, free_shuffles, join_groups, materialise
from sharebatch.llm.components import components
from sharebatch.llm.exact_dedup import filter_cells, look_up, repeated_cells

WIDTH = 3
PERCENT = 90
HOT = 4096
BAND_RATIO = 1.4
SKETCH_WORDS = 16
MAX_STARS = 4
PAIR_ROUNDS = 3
#: Candidate pairs that are verified without looking for the best ones first.
FEW_PAIRS = 20_000
#: Rows of 16 bytes that are broadcast at most.
BROADCAST_ROWS = 500_000
#: Words whose hashes a worker remembers, and bytes of sets while it verifies.
_REMEMBERED = 100_000
_SET_BYTES = 24_000_000
_U = np.uint64


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_WORDS: dict[bytes, int] = {}


def shingles(text: bytes, width: int = WIDTH) -> np.ndarray:
    """Sorted distinct 64-bit hashes of a text's word n-grams."""
    words = text.lower().split()
    if not words:
        return np.zeros(0, _U)
    if len(words) < width:
        return np.array([xxhash.xxh3_64_intdigest(b"\x00".join(words), len(words))], _U)
    if len(_WORDS) > _REMEMBERED:
        _WORDS.clear()
    known = _WORDS
    for w in set(words):
        if w not in known:
            known[w] = xxhash.xxh3_64_intdigest(w)
    h = np.fromiter((known[w] for w in words), _U, len(words))
    n = len(words) - width + 1
    out = np.zeros(n, _U)
    for i in range(width):
        out = _mix(out + h[i : i + n] * _U(2 * i + 3))
    return np.unique(out)


@functools.lru_cache(maxsize=1 << 14)
def band_of(n: int, ratio: float = BAND_RATIO) -> int:
    return bisect.bisect_right(_bounds(n, ratio), n) - 1


@functools.lru_cache(maxsize=64)
def _bounds_up_to(limit: int, ratio: float) -> tuple[int, ...]:
    bounds = [1]
    while bounds[-1] <= limit:
        bounds.append(max(bounds[-1] + 1, int(bounds[-1] * ratio)))
    return tuple(bounds)


def _bounds(n: int, ratio: float) -> tuple[int, ...]:
    return _bounds_up_to(1 << max(n, 1).bit_length(), ratio)


def difference_bound(x: int, y: int, percent: int) -> int:
    return (x + y) * (100 - percent) // (100 + percent)


@functools.lru_cache(maxsize=1 << 12)
def segments_of_band(band: int, bounds: tuple[int, ...], percent: int) -> tuple[int, int]:
    """(segments, empty segments allowed for): H + 1 segments and some more, for segments that are empty in both sets."""
    low, top = bounds[band], bounds[band + 1] - 1
    h = difference_bound(top, top * 100 // percent, percent)
    expected = (h + 1) * math.exp(-low / (h + 1))
    spare = math.ceil(expected + 4 * math.sqrt(expected))
    return h + 1 + spare, spare


def bands_for(n: int, percent: int) -> list[tuple[int, int, int]]:
    """(band, segments, empty ones allowed for) under which a set of n shingles is indexed; where H is 0, only equal sets link."""
    low = -(-n * percent // 100)
    bounds = _bounds(n * 2 + 2, BAND_RATIO)
    found = [(b, *segments_of_band(b, bounds, percent)) for b in range(band_of(max(low, 1)), band_of(n) + 1)]
    return [(b, m, spare) for b, m, spare in found if m - spare > 1]


def band_bound(n: int, percent: int) -> int:
    """H + 1 of the band that a set of n shingles lies in."""
    if not n:
        return 0
    m, spare = segments_of_band(band_of(n), _bounds(n * 2 + 2, BAND_RATIO), percent)
    return m - spare


def indexed_keys(s: np.ndarray, percent: int) -> list[np.ndarray]:
    """A set's keys in each of its bands; empty segments count only if there are more of them than allowed for."""
    out = []
    for band, m, spare in bands_for(len(s), percent):
        where, sums = segment_sums(s, m)
        filled = np.bincount(where, minlength=m) > 0
        keys = keys_of(sums, band, np.arange(m))
        out.append(keys if m - int(filled.sum()) > spare else keys[filled])
    return out


def segment_sums(s: np.ndarray, m: int) -> tuple[np.ndarray, np.ndarray]:
    """Segment of every element, and the segments' sums (an order-free hash that one deletion changes by one term)."""
    where = ((s >> _U(20)) % _U(m)).astype(np.int64)
    sums = np.zeros(m, _U)
    np.add.at(sums, where, s)
    return where, sums


def keys_of(sums: np.ndarray, band: int, segment: np.ndarray) -> np.ndarray:
    salt = _mix(segment.astype(_U) + _U((band + 1) * 1_000_003))
    return _mix(sums ^ salt).view(np.int64)


def parity_sketch(s: np.ndarray) -> np.ndarray:
    cells = np.bincount(((s >> _U(40)) & _U(64 * SKETCH_WORDS - 1)).astype(np.int64), minlength=64 * SKETCH_WORDS) & 1
    return np.packbits(cells.astype(np.uint8)).view(np.int64)


def linked(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    both = len(np.intersect1d(x, y, assume_unique=True))
    return 100 * both >= percent * (len(x) + len(y) - both)


def _index(width: int, percent: int):
    """Sets, sketches and keys of every text; the text itself goes along compressed, for verification."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("ngrams", _WORDS.clear)
        pack = zstandard.ZstdCompressor(level=1)
        for batch in slices_of_bytes(batches, "text", 2_000_000):
            sizes, bounds, hashes, sketches, packed = [], [], [], [], []
            band_ends, keys, key_ends = [0], [], [0]
            for text in texts(batch):
                s = shingles(text, width)
                sizes.append(len(s))
                bounds.append(band_bound(len(s), percent))
                hashes.append(xxhash.xxh3_128_digest(s.tobytes()))
                sketches.append(parity_sketch(s))
                packed.append(pack.compress(text))
                for own in indexed_keys(s, percent) if len(s) else ():
                    keys.append(own)
                    key_ends.append(key_ends[-1] + len(own))
                band_ends.append(len(keys))
            flat = pa.array(np.concatenate(keys) if keys else np.zeros(0, np.int64))
            by_band = pa.ListArray.from_arrays(pa.array(key_ends, pa.int32()), flat)
            arrays = [
                batch.column("rid"),
                batch.column("doc_id"),
                pa.array(sizes, pa.int64()),
                pa.array(bounds, pa.int64()),
                pa.array(hashes, pa.binary()),
                pa.ListArray.from_arrays(pa.array(np.arange(len(sizes) + 1) * SKETCH_WORDS, pa.int32()), pa.array(np.concatenate(sketches))),
                pa.ListArray.from_arrays(pa.array(band_ends, pa.int32()), by_band),
                pa.array(packed, pa.binary()),
            ]
            yield pa.RecordBatch.from_arrays(arrays, ["rid", "doc_id", "n", "bound", "set_hash", "sketch", "keys", "packed"])

    return run


def _deletions(width: int, percent: int):
    """For sets with some hot keys: (kind, key, rid).

    Kind 1: hot keys that the set keeps, more than half of a band's being hot.  Kind 0: keys of the other segments and of
    their one-deletion neighbourhoods.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unpack = zstandard.ZstdDecompressor()
        for batch in slices(batches, 64):
            out_rid, out_key, out_kind = [], [], []
            for rid, blob, hot in zip(batch.column("rid").to_pylist(), batch.column("packed").to_pylist(), batch.column("hot").to_pylist(), strict=True):
                s = shingles(unpack.decompress(blob), width)
                dear = np.array(hot, np.int64)
                for band, m, spare in bands_for(len(s), percent):
                    where, sums = segment_sums(s, m)
                    keys = keys_of(sums, band, np.arange(m))
                    is_hot = np.isin(keys, dear)
                    if not is_hot.any():
                        continue
                    if 2 * int(is_hot.sum()) > m - spare:
                        found = keys[is_hot]
                    else:
                        stay = ~is_hot[where]
                        fewer = keys_of(sums[where[stay]] - s[stay], band, where[stay])
                        found = np.unique(np.concatenate([fewer, keys[~is_hot]]))
                        # a key of their own space: these sets meet among themselves
                        found = _mix(found.view(_U) ^ _U(0x5851F42D4C957F2D)).view(np.int64)
                    out_kind += [int(2 * int(is_hot.sum()) > m - spare)] * len(found)
                    out_key.append(found)
                    out_rid += [rid] * len(found)
            keys = pa.array(np.concatenate(out_key) if out_key else np.zeros(0, np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(out_kind, pa.int32()), keys, pa.array(out_rid, batch.schema.field("rid").type)], ["kind", "key", "rid"])

    return run


def _verify(width: int, percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("ngrams", _WORDS.clear)
        unpack = zstandard.ZstdDecompressor()
        known: dict[int, np.ndarray] = {}
        held = 0

        def set_of(rid: int, blob: bytes) -> np.ndarray:
            nonlocal held
            if rid not in known:
                if held > _SET_BYTES:
                    known.clear()
                    held = 0
                known[rid] = shingles(unpack.decompress(blob), width)
                held += known[rid].nbytes
            return known[rid]

        for batch in slices(batches, 256):
            a, b = batch.column("a").to_pylist(), batch.column("b").to_pylist()
            pa_, pb = batch.column("pa").to_pylist(), batch.column("pb").to_pylist()
            yes = [linked(set_of(x, p), set_of(y, q), percent) for x, y, p, q in zip(a, b, pa_, pb, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], ["a", "b"]).filter(pa.array(yes, pa.bool_()))

    return run


def _may_link(percent: int, words: int = SKETCH_WORDS) -> Column:
    """Sizes and sketches allow the threshold; folding a sketch upon itself keeps it a lower bound."""
    low, high = F.least("na", "nb"), F.greatest("na", "nb")
    apart = sum((F.bit_count(F.col("sa")[i].bitwiseXOR(F.col("sb")[i])) for i in range(words)), F.lit(0))
    return (low * 100 >= high * percent) & (apart * (100 + percent) <= (F.col("na") + F.col("nb")) * (100 - percent))


class _Linker:
    """Rounds of candidate pairs, verification and contraction."""

    def __init__(self, groups: DataFrame, sets: DataFrame, width: int, percent: int):
        self.groups, self.sets, self.width, self.percent = groups, sets, width, percent
        #: (rid, comp) of the sets whose component has another name than theirs
        self.moved = materialise(groups.select("rid", F.col("rid").alias("comp")).limit(0), "moved")
        self.tested: DataFrame | None = None

    def verify(self, pairs: DataFrame) -> DataFrame:
        fresh = pairs if self.tested is None else pairs.join(self.tested, ["a", "b"], "left_anti")
        light = self.sets.select("rid", "n", "sketch")
        named = lambda x: light.select(F.col("rid").alias(x), F.col("n").alias(f"n{x}"), F.col("sketch").alias(f"s{x}"))
        possible = materialise(fresh.join(named("a"), "a").join(named("b"), "b").where(_may_link(self.percent)).select("a", "b"), "possible")
        self.tested = possible if self.tested is None else self.tested.unionByName(possible)
        heavy = lambda x: self.sets.select(F.col("rid").alias(x), F.col("packed").alias(f"p{x}"))
        both = possible.join(heavy("a"), "a").join(heavy("b"), "b").select("a", "b", "pa", "pb")
        return both.mapInArrow(_verify(self.width, self.percent), "a long, b long")

    def named(self, rows: DataFrame, rid: str, comp: str) -> DataFrame:
        """Add the component of the set in column ``rid``."""
        moved = self.moved.select(F.col("rid").alias(rid), F.col("comp").alias("_comp"))
        return rows.join(_bounded(moved), rid, "left").withColumn(comp, F.coalesce("_comp", rid)).drop("_comp")

    def contract(self, links: DataFrame) -> None:
        between = self.named(self.named(links, "a", "ca"), "b", "cb")
        roots = materialise(components(between.select(F.col("ca").alias("a"), F.col("cb").alias("b"))), "roots")
        again = self.moved.join(roots.withColumnRenamed("node", "comp"), "comp", "left").select("rid", F.coalesce("root", "comp").alias("comp"))
        self.moved = materialise(again.unionByName(roots.select(F.col("node").alias("rid"), F.col("root").alias("comp"))), "moved")

    def open_groups(self) -> DataFrame:
        """Rows of keys that still hold several components; keys of one component never need another look."""
        rows = self.named(self.groups, "rid", "comp")
        opened = rows.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count("*").alias("c"))
        rows = materialise(meet_counts(rows.drop("c"), opened.where("lo <> hi").select("key", "c"), "open-keys"), "open")
        self.groups = rows.drop("comp")
        return rows

    def star(self, met: DataFrame) -> DataFrame:
        """For every set the leader that it shares most keys with: one pair per set."""
        times = met.groupBy("rid", "lead").agg(F.count("*").alias("times"))
        best = times.groupBy("rid").agg(F.max_by("lead", F.struct("times", "lead")).alias("lead"))
        return best.select(F.least("lead", "rid").alias("a"), F.greatest("lead", "rid").alias("b")).distinct()

    def link(self, pairs: DataFrame) -> int:
        """Verify pairs and contract what they link; the number of links."""
        links = materialise(self.verify(pairs), "links")
        found = links.count()
        if found:
            self.contract(links)
        free_shuffles(self.groups.sparkSession)
        return found

    def rest(self, rows: DataFrame) -> DataFrame:
        """All pairs of different components that share a key, but for pairs of spared sets at hot keys."""
        sizes = rows.groupBy("key", "comp").agg(F.count("*").alias("size"))
        main = sizes.groupBy("key").agg(F.max_by("comp", F.struct("size", "comp")).alias("main"))
        # sizes and sketches of half the length travel along, so that the join itself leaves out what cannot link; then pairs
        # must share as many keys as their sizes ask for, unless hot keys were taken from one of them
        half = SKETCH_WORDS // 2
        folded = F.array(*[F.col("sketch")[i].bitwiseXOR(F.col("sketch")[i + half]) for i in range(half)])
        light = self.sets.select("rid", "n", F.when(F.col("spent"), 0).otherwise(F.col("bound")).alias("bound"), folded.alias("sketch"))
        marked = rows.join(main, "key").join(light, "rid")
        outside = marked.where("comp <> main").select(
            F.col("key").alias("kx"), F.col("rid").alias("x"), F.col("comp").alias("cx"), F.col("compare").alias("ex"), F.col("n").alias("nb"), F.col("bound").alias("bb"), F.col("sketch").alias("sb")
        )
        inside = marked.select("key", "rid", "comp", "compare", "main", F.col("n").alias("na"), F.col("bound").alias("ba"), F.col("sketch").alias("sa"))
        meets = (F.col("key") == F.col("kx")) & F.expr("comp <> cx AND (comp = main OR rid < x) AND (compare OR ex)")
        met = inside.join(outside, meets & _may_link(self.percent, half))
        differences = F.floor((F.col("na") + F.col("nb")) * (100 - self.percent) / F.lit(100 + self.percent))
        smaller = F.when((F.col("ba") == 0) | (F.col("bb") == 0), 0).when(F.col("na") <= F.col("nb"), F.col("ba")).otherwise(F.col("bb"))
        pairs = met.groupBy(F.least("x", "rid").alias("a"), F.greatest("x", "rid").alias("b"), (smaller - differences).cast("long").alias("need")).agg(F.count("*").alias("met"))
        return pairs.where("met >= need").select("a", "b", (F.col("met") - F.col("need")).alias("spare"))

    def link_between(self, pairs: DataFrame) -> None:
        """Verify what is needed of ``pairs`` to know which components are linked.

        First the pair with most keys to spare of every two components; most others then lie inside a component.
        """
        for _ in range(PAIR_ROUNDS):
            named = self.named(self.named(pairs, "a", "ca"), "b", "cb").where("ca <> cb")
            pairs = materialise(named.select("a", "b", "spare", F.least("ca", "cb").alias("x"), F.greatest("ca", "cb").alias("y")), "pairs")
            best = pairs.groupBy("x", "y").agg(F.max_by(F.struct("a", "b"), F.struct("spare", "a", "b")).alias("p")).select("p.a", "p.b")
            n, between = pairs.count(), best.count()
            if n <= FEW_PAIRS or n <= 2 * between or self.link(best) * 20 < between:
                break
            pairs = pairs.select("a", "b", "spare")
        self.link(pairs.select("a", "b"))

    def run(self) -> DataFrame:
        met = self.groups.where("lead <> rid")
        for turn in range(MAX_STARS + 1):
            found = self.link(self.star(met))
            rows = self.open_groups()
            left = rows.groupBy("key", "comp").agg(F.count("*").alias("s")).groupBy("key").agg(F.sum("s").alias("all"), F.max("s").alias("main"))
            work, n = left.agg(F.sum((F.col("all") - F.col("main")) * F.col("all")), F.sum("all")).first()
            if not n:
                return self.moved
            # two rounds at every size, further ones while there is much to compare and they still link
            if turn and (work <= 16 * n + 100_000 or found * 500 < n):
                break
            # popular sets share keys with many others: the best ones to lead
            rows = rows.withColumn("popular", F.sum("c").over(Window.partitionBy("rid")))
            other = rows.groupBy("key").agg(F.max(F.struct("popular", "comp", "rid")).alias("o"), F.count("*").alias("c"))
            met = meet_counts(rows.drop("lead", "c"), other, "others").where("o.comp <> comp").select("rid", F.col("o.rid").alias("lead"))
        self.link_between(self.rest(rows))
        return self.moved


def meet_counts(rows: DataFrame, counted: DataFrame, name: str) -> DataFrame:
    """``rows`` joined on key with the aggregate ``counted``, whose column ``c`` counts a key's rows."""
    counted = materialise(counted, name)
    return join_groups(rows, "key", counted, "c", counted.agg(F.sum("c")).first()[0] or 0, small=0)


def _grouped(keys: DataFrame) -> DataFrame:
    """Rows of keys that at least two sets share, with the number of sets and the smallest."""
    return meet_counts(keys, keys.groupBy("key").agg(F.count("*").alias("c"), F.min("rid").alias("lead")).where("c > 1"), "shared-keys")


def _bounded(rows: DataFrame) -> DataFrame:
    """A stored table of narrow rows, to be broadcast if it is small."""
    return F.broadcast(rows) if rows.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else rows


def _same_ids(rows: DataFrame, moved: DataFrame, total: int) -> DataFrame:
    """(node, root) of components that rows of one id connect.  Only possibly repeated ids shuffle with their sets."""
    ids = rows.where("doc_id IS NOT NULL").withColumn("h", F.xxhash64("doc_id"))
    cells = filter_cells(total)
    filled = materialise(repeated_cells(ids, "h", cells), "bloom-ids")
    suspects = look_up(ids, "h", filled, cells, "again", total).where("again").select("doc_id", "rid")
    first = suspects.groupBy("doc_id").agg(F.min("rid").alias("a"), F.max("rid").alias("b")).where("a <> b").select("doc_id", "a")
    pairs = materialise(suspects.join(first, "doc_id").where("rid <> a").select("a", F.col("rid").alias("b")).distinct(), "same-ids")
    for x in ("a", "b"):
        pairs = pairs.join(moved.select(F.col("rid").alias(x), F.col("comp").alias(f"c{x}")), x, "left")
    return components(pairs.select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b")))


def near_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, percent: int = PERCENT, hot: int = HOT) -> DataFrame:
    """(doc_id, n_shingles, component_id) for every row."""
    wanted = docs.select(F.monotonically_increasing_id().alias("rid"), F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    kind = dict(wanted.dtypes)["doc_id"]
    schema = f"rid long, doc_id {kind}, n long, bound long, set_hash binary, sketch array<long>, keys array<array<long>>, packed binary"
    index = materialise(wanted.mapInArrow(_index(width, percent), schema), "sets")

    # one representative for each class of equal sets; only possibly repeated ones shuffle
    some = index.where("n > 0").withColumn("h", F.xxhash64("set_hash"))
    total = index.count()
    cells = filter_cells(total)
    filled = materialise(repeated_cells(some, "h", cells), "bloom")
    marked = look_up(some.select("rid", "doc_id", "n", "set_hash", "keys", "h"), "h", filled, cells, "suspect", total)
    suspects = marked.where("suspect").select("rid", "doc_id", "set_hash")
    classes = suspects.groupBy("set_hash").agg(F.min("rid").alias("head"), F.min("doc_id").alias("least"), F.count("*").alias("members"))
    classes = materialise(classes, "classes")
    light = marked.select("rid", "keys", "suspect")
    chosen = light.where("NOT suspect").unionByName(light.where("suspect").join(classes.select(F.col("head").alias("rid")), "rid", "left_semi"))

    keys = chosen.select("rid", F.explode(F.flatten("keys")).alias("key"))
    groups = materialise(_grouped(keys), "groups")
    free_shuffles(docs.sparkSession)
    dear = groups.where(F.col("c") > hot)
    groups = groups.withColumn("compare", F.lit(True))
    spent = dear.select("rid").distinct().withColumn("spent", F.lit(True))
    if not dear.isEmpty():
        # sets with hot keys in more than half of a band's segments are compared at them
        lists = dear.groupBy("rid").agg(F.collect_list("key").alias("hot"))
        texts_of = index.select("rid", "packed").join(lists, "rid")
        more = materialise(texts_of.mapInArrow(_deletions(width, percent), "kind int, key long, rid long").distinct(), "allocated")
        full = more.where("kind = 1").select("key", "rid", F.lit(True).alias("full"))
        cool = groups.where(F.col("c") <= hot)
        warm = groups.where(F.col("c") > hot).drop("compare").join(full, ["key", "rid"], "left").withColumn("compare", F.coalesce("full", F.lit(False))).drop("full")
        spared = _grouped(more.where("kind = 0").select("key", "rid")).withColumn("compare", F.lit(True))
        groups = materialise(cool.unionByName(warm).unionByName(spared), "groups")
    free_shuffles(docs.sparkSession)
    sets = index.select("rid", "n", "bound", "sketch", "packed").join(groups.select("rid").distinct(), "rid", "left_semi")
    sets = sets.join(spent, "rid", "left").withColumn("spent", F.coalesce("spent", F.lit(False)))
    moved = _Linker(groups, materialise(sets, "candidates"), width, percent).run()

    # every row with its set's representative; rows of one id are one node
    alone = marked.where("NOT suspect").select("rid", "doc_id", "n").unionByName(index.where("n = 0").select("rid", "doc_id", "n"))
    heads = classes.select("set_hash", "head", "members", "least")
    shared = join_groups(marked.where("suspect").select("doc_id", "n", "set_hash"), "set_hash", heads, "members", total)
    every = alone.select("doc_id", "rid").unionByName(shared.select("doc_id", F.col("head").alias("rid")))
    roots = _same_ids(every, moved, total)
    if not roots.isEmpty():
        again = moved.join(roots.withColumnRenamed("node", "comp"), "comp", "left").select("rid", F.coalesce("root", "comp").alias("comp"))
        moved = materialise(again.unionByName(roots.select(F.col("node").alias("rid"), F.col("root").alias("comp"))), "moved")

    # smallest id of every component of several sets
    in_several = materialise(moved.unionByName(moved.select(F.col("comp").alias("rid"), "comp").distinct()), "several")
    least = classes.select(F.col("head").alias("rid"), "least").unionByName(alone.select("rid", F.col("doc_id").alias("least"))).join(_bounded(in_several), "rid")
    smallest = least.groupBy("comp").agg(F.min("least").alias("component"))
    named = materialise(in_several.join(smallest, "comp").select("rid", "component"), "named")
    columns = ["doc_id", F.col("n").alias("n_shingles")]
    own = alone.join(_bounded(named), "rid", "left").select(*columns, F.coalesce("component", "doc_id").alias("component_id"))
    head = heads.join(_bounded(named.withColumnRenamed("rid", "head")), "head", "left").select("set_hash", "members", F.coalesce("component", "least").alias("component_id"))
    copies = join_groups(marked.where("suspect").select("doc_id", "n", "set_hash"), "set_hash", materialise(head, "heads"), "members", total)
    return own.unionByName(copies.select(*columns, "component_id"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """The rows of ``docs`` that are the smallest id of their component, all columns; rows without an id stay."""
    gone = near_components(docs, id_col, text_col, width, percent).where("doc_id <> component_id").select(F.col("doc_id").alias("_gone")).distinct()
    return docs.join(_bounded(materialise(gone, "near-copies")), F.col(id_col) == F.col("_gone"), "left_anti")


def op9_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_components(documents(spark, sf_dir))


OP9_SQL = f"""
WITH RECURSIVE d AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS w FROM documents
), sh AS MATERIALIZED (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 3 THEN list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2])
                                      WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM d
), n AS MATERIALIZED (
  SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id
), links AS MATERIALIZED (
  SELECT p.a, p.b FROM (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM sh x JOIN sh y ON x.s = y.s AND x.doc_id <> y.doc_id GROUP BY ALL) p
  JOIN n na ON na.doc_id = p.a JOIN n nb ON nb.doc_id = p.b WHERE 100 * c >= 90 * (na.n + nb.n - c)
), reach AS (
  SELECT a, b FROM links UNION SELECT reach.a, links.b FROM reach JOIN links ON reach.b = links.a
), least_one AS (
  SELECT a, min(b) AS b FROM reach GROUP BY a
)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, least(d.doc_id, coalesce(l.b, d.doc_id)) AS component_id
FROM d LEFT JOIN n ON n.doc_id = d.doc_id LEFT JOIN least_one l ON l.a = d.doc_id
"""
