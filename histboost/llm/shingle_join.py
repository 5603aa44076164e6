"""Exact Jaccard self-join on word shingles: size bands, tiles, bitmap bounds, exact intersection.

A document's set is its distinct hashed shingles.  Two sets with Jaccard >= t have sizes within a
factor t, so sets live in geometric size bands and meet in the band of the smaller one.  There, a pair
differs in at most D elements (D follows from the band), so of more than D slices of the hash space at
least one slice is the same in both sets.  A *tile* is the sets of a band that agree in one slice:
every link lies inside a tile, and sets that share only a passage hardly ever meet in one.  Within a
tile a hashed bitmap per set bounds the overlap from above (common bits, plus what collisions can
hide); pairs that pass are settled by intersecting the sorted arrays.

Only components are asked for, so a tile never lists its pairs.  Equal sets are one representative.

* A pair with d differences agrees in all but d slices.  Sets that share fewer tiles of a band than any partner
  there would leave them are out at once: those that only have a passage in common.
* Tiles of a few sets: their pairs are counted over all tiles; a pair that shares too few for its sizes is out.
* Crowded tiles, each set of members once: first every member against one other (the first set of a tile; of
  those, the one that it shares most tiles with), then a spanning forest of what the bitmaps allow between
  members that are still in different components, then all that is left: what exact tests refused and what
  hid behind it.  Tiles are cut into chunks of bounded size, and chunk pairs are the tasks.

Every link is then either tested or inside a component, so the components are exact.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._support import column_of, materialise, small, texts_of
from .components import connected_components, rough_components

_A, _B, _C = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB))
#: Sets of a tile whose pairs are counted, rows of a chunk of a crowded tile, spare slices against empty ones, ratio of a band's ends, least bits of a bitmap.
FEW, CHUNK, SPARE, BAND, LEAST_BITS = 8, 2048, 3, 1.5, 256


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit words."""
    x = (x ^ (x >> np.uint64(30))) * _B
    x = (x ^ (x >> np.uint64(27))) * _C
    return x ^ (x >> np.uint64(31))


_BYTE = mixed(np.arange(256, dtype=np.uint64) * _A + _B)
_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def _powers(n: int) -> np.ndarray:
    """_A ** 0 .. _A ** (n - 1), modulo 2 ** 64."""
    out = np.full(n, _A, np.uint64)
    out[0] = 1
    return np.multiply.accumulate(out)


_POWER = _powers(4096)


def word_hashes(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(64-bit hash, first byte) of every word: runs without ASCII white space, A-Z lower-cased.
    A word's hash is a polynomial over scrambled bytes, and its length; all words of ``data`` at once."""
    chars = np.frombuffer(data, np.uint8)
    inside = ~_SPACE[chars]
    edge = np.diff(inside, prepend=False, append=False)
    at = np.nonzero(edge)[0]
    starts, ends = at[::2], at[1::2]
    if not len(starts):
        return np.zeros(0, np.uint64), starts
    size = ends - starts
    where = np.nonzero(inside)[0]
    within = where - np.repeat(starts, size)
    power = _POWER if size.max() <= len(_POWER) else _powers(int(size.max()))
    first = np.concatenate([[0], np.cumsum(size)[:-1]])
    sums = np.add.reduceat(_BYTE[_LOWER[chars[where]]] * power[within], first)
    return mixed(sums + size.astype(np.uint64) * _C), starts


#: Bytes of text that are hashed at once.
BLOCK = 1 << 19


def shingle_sets(texts: list[str], width: int) -> Iterator[np.ndarray]:
    """For each text the sorted distinct 64-bit hashes of its word shingles; of the whole sequence if that is
    shorter; none without words.  Texts are hashed in blocks of about ``BLOCK`` bytes, a longer one by itself."""
    raw = [t.encode("utf-8", "surrogatepass") for t in texts]
    lo = 0
    while lo < len(raw):
        hi, size = lo + 1, len(raw[lo])
        while hi < len(raw) and size + len(raw[hi]) < BLOCK:
            size += len(raw[hi])
            hi += 1
        words, starts = word_hashes(b" ".join(raw[lo:hi]))
        edges = np.concatenate([[0], np.cumsum([len(x) + 1 for x in raw[lo:hi]])])
        cut = np.searchsorted(starts, edges)
        full = np.full(max(0, len(words) - width + 1), np.uint64(width), np.uint64)
        for k in range(width):
            full = mixed(full * _A + words[k : k + len(full)])
        for a, b in zip(cut[:-1], cut[1:]):
            if b - a >= width:
                yield np.unique(full[a : b - width + 1])
            elif b > a:
                one = np.full(1, np.uint64(b - a), np.uint64)
                for k in range(a, b):
                    one = mixed(one * _A + words[k : k + 1])
                yield one
            else:
                yield np.zeros(0, np.uint64)
        lo = hi


def shingles(text: str, width: int) -> np.ndarray:
    return next(shingle_sets([text], width))


def band_of(n: np.ndarray | int) -> np.ndarray:
    return np.floor(np.log(np.maximum(n, 1)) / math.log(BAND) + 1e-9).astype(np.int64)


def band_slices(band: int, percent: int) -> int:
    """Slices of a band: one more than the most differences of a pair whose smaller set is in it, and some spare."""
    top = math.ceil(BAND ** (band + 1)) + 1  # beyond the band's largest size, rounding included
    return differences(top, top * 100 // percent, percent) + 1 + SPARE


def differences(a: int, b: int, percent: int) -> int:
    """Most elements in just one of two sets of these sizes with 100 * common >= percent * union."""
    return (a + b) * (100 - percent) // (100 + percent)


def least_common(a: np.ndarray, b: np.ndarray, percent: int) -> np.ndarray:
    """Least common elements of a link: 100 * c >= percent * (a + b - c)."""
    return -(-(percent * (a + b)) // (100 + percent))


def tile_keys(found: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """(bands, keys) of a set: one key per slice that a link may share, in each band where it may meet a partner."""
    n = len(found)
    bands, keys = [], []
    for band in range(int(band_of(-(-n * percent // 100))), int(band_of(n)) + 1):
        m = band_slices(band, percent)
        slice_ = ((found >> np.uint64(32)) * np.uint64(m)) >> np.uint64(32)
        starts = np.nonzero(np.diff(slice_, prepend=np.uint64(m)))[0]
        sums = np.add.reduceat(mixed(found * _A + _B), starts)
        own = mixed(sums + (slice_[starts] + np.uint64(band << 32)) * _C)
        if m - len(starts) > SPARE:  # so many empty slices that the shared one may be among them
            empty = np.setdiff1d(np.arange(m, dtype=np.uint64), slice_[starts])
            own = np.concatenate([own, mixed((empty + np.uint64(band << 32)) * _C + _B)])
        keys.append(own & ~np.uint64(63) | np.uint64(band))  # a band's number in the last bits
        bands.append(np.full(len(own), band))
    return np.concatenate(bands), np.concatenate(keys)


def bitmap(found: np.ndarray) -> np.ndarray:
    """One bit per element at its hash, in four to eight times as many bits as elements (a power of two), as words."""
    size = max(LEAST_BITS, 1 << (4 * len(found) - 1).bit_length())
    bits = np.zeros(size, np.uint8)
    bits[(mixed(found + _C) & np.uint64(size - 1)).astype(np.int64)] = 1
    return np.packbits(bits, bitorder="little").view(np.uint64)


def folded(bits: np.ndarray, words: int) -> np.ndarray:
    """The bitmap of the same elements in fewer words (powers of two)."""
    while len(bits) > words:
        bits = bits[: len(bits) // 2] | bits[len(bits) // 2 :]
    return bits


def set_id(found: np.ndarray) -> int:
    """A set's name: 64 bits of its elements' sums, as a signed word."""
    sums = np.array([mixed(found).sum(), mixed(found * _A + _C).sum() + np.uint64(len(found))], np.uint64)
    return int((sums[:1] ^ mixed(sums[1:])).view(np.int64)[0])


def _sets(width: int, id_col: str, text_col: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small(batches):
            found = list(shingle_sets(texts_of(batch, text_col), width))
            yield pa.RecordBatch.from_arrays(
                [column_of(batch, id_col).cast(pa.int64()), pa.array([len(f) for f in found], pa.int64()), pa.array([set_id(f) if len(f) else None for f in found], pa.int64())], names=["doc_id", "n_shingles", "sid"]
            )

    return run


def _keys(width: int, percent: int, text_col: str):
    """One row (key, set) per tile of each set that a batch has not had before."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small(batches):
            seen: set[int] = set()
            keys, heads = [], []
            for found in shingle_sets(texts_of(batch, text_col), width):
                if len(found) and (name := set_id(found)) not in seen:
                    seen.add(name)
                    _, own = tile_keys(found, percent)
                    keys.append(own)
                    heads.append(np.full(len(own), name, np.int64))
                    if sum(map(len, keys)) > 500_000:
                        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys).view(np.int64)), pa.array(np.concatenate(heads))], names=["key", "sid"])
                        keys, heads = [], []
            if keys:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(keys).view(np.int64)), pa.array(np.concatenate(heads))], names=["key", "sid"])

    return run


def _arrays(width: int, text_col: str):
    """(sid, n, bits, shingles) of the texts that have the set they are asked for."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small(batches):
            sids = column_of(batch, "sid").to_pylist()
            found = [(s, f) for s, f in zip(sids, shingle_sets(texts_of(batch, text_col), width)) if len(f) and set_id(f) == s]
            yield pa.RecordBatch.from_arrays(
                [pa.array([s for s, _ in found], pa.int64()), pa.array([len(f) for _, f in found], pa.int64()), pa.array([bitmap(f).tobytes() for _, f in found], pa.binary()), pa.array([f.tobytes() for _, f in found], pa.binary())],
                names=["sid", "n", "bits", "shingles"],
            )

    return run


def overlap_bound(n: np.ndarray, ones: np.ndarray, m: np.ndarray, others: np.ndarray, common: np.ndarray) -> np.ndarray:
    """Most common elements of sets with n and m elements, ``ones`` and ``others`` bits set, ``common`` of them shared.
    A bit that only one set has stands for an element at least that the other lacks."""
    return np.minimum(n - (ones - common), m - (others - common))


def _likely(percent: int):
    """Which of the pairs (a, b) the sizes and bitmaps allow."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for a, b, n, m, x, y in zip(*(column_of(batch, c).to_pylist() for c in ("a", "b", "a_n", "b_n", "a_bits", "b_bits"))):
                need = -(-(percent * (n + m)) // (100 + percent))
                if min(n, m) >= need:
                    u, v = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                    words = min(len(u), len(v))
                    u, v = folded(u, words), folded(v, words)
                    ones, others, common = (int(np.bitwise_count(z).sum()) for z in (u, v, u & v))
                    if min(n - ones + common, m - others + common) >= need:
                        out.append((a, b))
            yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in out], pa.int64()) for k in (0, 1)], names=["a", "b"])

    return run


def _settle(percent: int):
    """Which of the pairs (a, b) link, by intersection of the sorted arrays."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for a, b, s, t in zip(*(column_of(batch, c).to_pylist() for c in ("a", "b", "a_set", "b_set"))):
                u, v = np.frombuffer(s, np.uint64), np.frombuffer(t, np.uint64)
                common = len(np.intersect1d(u, v, assume_unique=True))
                if 100 * common >= percent * (len(u) + len(v) - common):
                    out.append((a, b))
            yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in out], pa.int64()) for k in (0, 1)], names=["a", "b"])

    return run


class _Forest:
    """Which rows of a task are joined so far, by pairs that are likely to link."""

    def __init__(self) -> None:
        self.up: dict[int, int] = {}

    def root(self, x: int) -> int:
        while (y := self.up.get(x, x)) != x:
            self.up[x] = x = self.up.get(y, y)
        return x

    def join(self, x: int, y: int) -> bool:
        x, y = self.root(x), self.root(y)
        self.up[max(x, y)] = min(x, y)
        return x != y


def _few_pairs(percent: int, rows: list[tuple], forest: _Forest | None, out: list[tuple[int, int]]) -> None:
    """The pairs of a small task, one by one, on Python's integers.  Rows: (side, sid, comp, n, bits)."""
    words = min(len(r[4]) for r in rows) // 8
    rows = [(*r, int.from_bytes(r[4] if len(r[4]) == words * 8 else folded(np.frombuffer(r[4], np.uint64), words).tobytes(), "little")) for r in rows]
    diagonal = all(r[0] == 0 for r in rows)
    for k, (side, sid, comp, n, _, x) in enumerate(rows):
        for other, sid2, comp2, m, _, y in rows[k + 1 :]:
            need = -(-(percent * (n + m)) // (100 + percent))
            if comp != comp2 and (diagonal or side != other) and min(n, m) >= need and (forest is None or forest.root(comp) != forest.root(comp2)):
                common = (x & y).bit_count()
                if min(n - x.bit_count() + common, m - y.bit_count() + common) >= need:
                    out.append((min(sid, sid2), max(sid, sid2)))
                    if forest is not None:
                        forest.join(comp, comp2)


def _many_pairs(percent: int, rows: list[tuple], forest: _Forest | None, out: list[tuple[int, int]]) -> None:
    """The pairs of a task, a left row against all right rows at once."""
    words = min(len(r[4]) for r in rows) // 8
    diagonal = all(r[0] == 0 for r in rows)
    left = [r for r in rows if r[0] == 0]
    right = left if diagonal else [r for r in rows if r[0] == 1]
    sides = []
    for part in (left, right):
        bits = np.array([folded(np.frombuffer(r[4], np.uint64), words) for r in part]).reshape(len(part), words)
        sides.append((*(np.array([r[c] for r in part], np.int64) for c in (1, 2, 3)), bits, np.bitwise_count(bits).sum(axis=1, dtype=np.int64)))
    (sid, comp, n, bits, ones), (sid2, comp2, m, bits2, others) = sides
    now, now2 = comp.copy(), comp2.copy()  # components under the forest
    for k in range(len(left)):
        need = least_common(n[k], m, percent)
        ok = (now2 != now[k]) & (np.minimum(n[k], m) >= need)
        if diagonal:
            ok[: k + 1] = False
        at = np.nonzero(ok)[0]
        if len(at):
            common = np.bitwise_count(bits[k] & bits2[at]).sum(axis=1, dtype=np.int64)
            at = at[overlap_bound(n[k], ones[k], m[at], others[at], common) >= need[at]]
            if forest is not None and len(at):
                at = at[np.unique(now2[at], return_index=True)[1]]  # one pair per component is enough
                joined = np.append(now2[at], now[k])
                for labels in (now, now2):
                    labels[np.isin(labels, joined)] = joined.min()
            out += zip(np.minimum(sid[k], sid2[at]).tolist(), np.maximum(sid[k], sid2[at]).tolist())


def _open_pairs(percent: int, spanning: bool):
    """Pairs across components that the sizes and the bitmaps allow; tasks (key, i, j) come one after the other.
    ``spanning``: only as many as join what the allowed pairs of the task join."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, rows = None, []

        def finish(out: list[tuple[int, int]]) -> None:
            if len(rows) > 1:
                (_few_pairs if len(rows) <= 12 else _many_pairs)(percent, rows, _Forest() if spanning else None, out)

        def found(out: list[tuple[int, int]]) -> pa.RecordBatch:
            out = list(set(out))
            return pa.RecordBatch.from_arrays([pa.array([p[k] for p in out], pa.int64()) for k in (0, 1)], names=["a", "b"])

        for batch in batches:
            out: list[tuple[int, int]] = []
            for key, i, j, *row in zip(*(column_of(batch, c).to_pylist() for c in ("key", "i", "j", "side", "sid", "comp", "n", "bits"))):
                if (key, i, j) != task:
                    finish(out)
                    task, rows = (key, i, j), []
                rows.append(tuple(row))
            yield found(out)
        out = []
        finish(out)
        yield found(out)

    return run


def _slim(sets: DataFrame, c: str) -> DataFrame:
    return sets.select(F.col("sid").alias(c), F.col("n").alias(f"{c}_n"), F.col("bits").alias(f"{c}_bits"))


def _verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs that link.  Only arrays that some pair needs are moved."""
    pairs = materialise(pairs, "likely-pairs")
    ids = pairs.select(F.explode(F.array("a", "b")).alias("sid")).distinct()
    needed = materialise(sets.select("sid", "shingles").join(ids, "sid", "left_semi"), "needed-arrays")
    side = lambda c: needed.select(F.col("sid").alias(c), F.col("shingles").alias(f"{c}_set"))
    return materialise(pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "a_set", "b_set").mapInArrow(_settle(percent), "a long, b long"), "shingle-links")


def _shared_tiles(df: DataFrame, width: int, percent: int, text_col: str) -> DataFrame:
    """(key, sid) of the tiles with two sets or more."""
    keys = df.select(text_col).mapInArrow(_keys(width, percent, text_col), "key long, sid long")
    in_key = Window.partitionBy("key").orderBy("sid")
    rows = keys.select("key", "sid", F.lead("sid").over(in_key).alias("after"), F.first("sid").over(in_key).alias("least"))
    # A set shows in a tile once: at its last row there, unless it is both the first set and the last.
    last = (F.col("after").isNull() & (F.col("least") != F.col("sid"))) | (F.col("after").isNotNull() & (F.col("after") != F.col("sid")))
    return materialise(rows.filter(last).select("key", "sid"), "tiles")


def _different_tiles(tiles: DataFrame) -> DataFrame:
    """(key, members, weight): of tiles with the same members one, and how many there are."""
    mark = F.sum(F.xxhash64("sid").cast("decimal(38,0)"))
    each = tiles.groupBy("key").agg(F.count("*").alias("members"), mark.alias("mark")).filter("members > 1")
    return each.groupBy("members", "mark").agg(F.min("key").alias("key"), F.count("*").alias("weight")).select("key", "members", "weight")


def _band_sql(n: str) -> str:
    return f"floor(ln({n}) / ln({BAND}D) + 1e-9D)"


def _least_shared(a: str, b: str, band: str, percent: int) -> str:
    """SQL: tiles of a band that a link of these sizes shares at least: the band's most differences and one more,
    less the pair's own."""
    off, all_ = 100 - percent, 100 + percent
    top = f"(ceil(pow({BAND}D, {band} + 1)) + 1)"
    return f"({top} + {top} * 100 div {percent}) * {off} div {all_} + 1 - ({a} + {b}) * {off} div {all_}"


def _plausible(tiles: DataFrame, named: DataFrame, percent: int) -> DataFrame:
    """The rows of sets that share as many tiles of the row's band as their largest possible difference leaves."""
    band = F.col("key").bitwiseAND(63).cast("int").alias("band")
    counts = tiles.groupBy("sid", band).agg(F.count("*").alias("shared")).join(named.select("sid", "n"), "sid")
    own = F.expr(_least_shared("n", f"n * 100 div {percent}", "band", percent))
    lower = F.expr(_least_shared("n", f"least(n, ceil(pow({BAND}D, band + 1)))", "band", percent))
    keep = counts.filter(F.col("shared") >= F.when(F.col("band") >= F.expr(_band_sql("n")), own).otherwise(lower)).select("sid", "band")
    return materialise(tiles.select("key", "sid", band).join(keep, ["sid", "band"]).select("key", "sid"), "plausible-tiles")


def _counted_pairs(few: DataFrame, crowded: DataFrame, percent: int) -> DataFrame:
    """(a, b) of the pairs in small tiles that share as many tiles as a link must.  A set's crowded tiles count as
    shared: what is cut here wrongly low is met there."""
    members = few.groupBy("key", "weight").agg(F.array_sort(F.collect_list(F.struct("sid", "n"))).alias("m"))
    pairs = F.expr("flatten(transform(m, (x, i) -> transform(slice(m, i + 2, size(m)), y -> named_struct('a', x.sid, 'b', y.sid, 'a_n', x.n, 'b_n', y.n))))")
    near = F.expr(f"least(a_n, b_n) * 100 >= greatest(a_n, b_n) * {percent}")
    each = members.select("weight", F.explode(pairs).alias("p")).select("weight", "p.*").filter(near)
    counted = each.groupBy("a", "b", "a_n", "b_n").agg(F.sum("weight").alias("shared"))
    beside = crowded.groupBy("sid").agg(F.sum("weight").alias("w"))
    for side in ("a", "b"):
        counted = counted.join(beside.select(F.col("sid").alias(side), F.col("w").alias(f"{side}_w")), side, "left")
    more = F.least(F.coalesce("a_w", F.lit(0)), F.coalesce("b_w", F.lit(0)))
    return counted.filter(F.col("shared") + more >= F.expr(_least_shared("a_n", "b_n", _band_sql("least(a_n, b_n)"), percent))).select("a", "b")


def _set_arrays(df: DataFrame, wanted: DataFrame, named: DataFrame, width: int, id_col: str, text_col: str) -> DataFrame:
    """(sid, n, bits, shingles) of the wanted sets."""
    ids = wanted.join(named.filter("least_id is not null"), "sid").select("sid", F.col("least_id").alias("_id"))
    texts = df.select(F.col(id_col).alias("_id"), F.col(text_col).alias("text")).join(ids, "_id").select("sid", "text")
    sets = materialise(texts.mapInArrow(_arrays(width, "text"), "sid long, n long, bits binary, shingles binary"), "shingle-arrays")
    if sets.groupBy("sid").count().filter("count > 1").isEmpty():
        return sets
    return materialise(sets.dropDuplicates(["sid"]), "shingle-arrays")  # an id's rows repeat


def _hub_pairs(crowded: DataFrame) -> DataFrame:
    """(a, b): each member of a crowded tile and the first set of a tile that it shares most with."""
    hubs = crowded.groupBy("key").agg(F.min("sid").alias("hub"))
    shares = crowded.join(hubs, "key").filter("sid <> hub").groupBy("sid", "hub").agg(F.sum("weight").alias("n"))
    return shares.groupBy("sid").agg(F.max(F.struct("n", "hub")).alias("best")).select(F.col("best.hub").alias("a"), F.col("sid").alias("b"))


def _allowed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    full = pairs.join(_slim(sets, "a"), "a").join(_slim(sets, "b"), "b").select("a", "b", "a_n", "b_n", "a_bits", "b_bits")
    return full.mapInArrow(_likely(percent), "a long, b long")


def _open_links(crowded: DataFrame, sets: DataFrame, comps: DataFrame, percent: int, spanning: bool) -> DataFrame:
    """Links between sets that share a crowded tile and are in different components so far."""
    held = crowded.select("key", "sid").join(comps.select(F.col("node").alias("sid"), "label"), "sid", "left").withColumn("comp", F.coalesce("label", "sid")).drop("label")
    open_ = held.groupBy("key").agg(F.min("comp").alias("low"), F.max("comp").alias("high"), F.count("*").alias("members")).filter("low <> high")
    open_ = open_.select("key", F.ceil(F.col("members") / CHUNK).cast("int").alias("chunks"))
    member = held.join(open_, "key").join(sets.select("sid", "n", "bits"), "sid").withColumn("own", F.pmod(F.xxhash64("sid"), F.col("chunks")).cast("int"))
    tasks = F.expr("transform(sequence(0, chunks - 1), j -> if(j < own, named_struct('i', j, 'j', own, 'side', 1), named_struct('i', own, 'j', j, 'side', 0)))")
    dealt = member.withColumn("t", F.explode(tasks)).select("key", "t.i", "t.j", "t.side", "sid", "comp", "n", "bits")
    pairs = dealt.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j").mapInArrow(_open_pairs(percent, spanning), "a long, b long").distinct()
    return _verified(pairs, sets, percent)


def shingle_components(df: DataFrame, width: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``df``: doc_id, n_shingles, component_id (smallest id reachable by links, itself included).

    Documents link when 100 * common >= ``percent`` * union of their distinct ``width``-word shingles; a text
    with fewer words is one shingle, a null, empty or blank text has none and links with nothing.  Equal
    texts, repeated rows among them, link.  A row with a null id links with equal texts only, and names no
    component.  An empty table gives no rows.  Sets go by 64-bit names: up to 2 * 10**8 different texts the
    chance that any two share one stays below a thousandth.
    """
    docs = materialise(df.select(id_col, text_col).mapInArrow(_sets(width, id_col, text_col), "doc_id long, n_shingles long, sid long"), "shingle-sets")
    named = materialise(docs.filter("sid is not null").groupBy("sid").agg(F.min("doc_id").alias("least_id"), F.first("n_shingles").alias("n")), "shingle-representatives")
    tiles = _plausible(_shared_tiles(df, width, percent, text_col), named, percent)
    dealt = tiles.join(_different_tiles(tiles), "key")
    crowded = materialise(dealt.filter(F.col("members") > FEW).select("key", "sid", "weight"), "crowded-tiles")
    few = dealt.filter(F.col("members") <= FEW).join(named.select("sid", "n"), "sid").select("key", "weight", "sid", "n")
    counted = materialise(_counted_pairs(few, crowded, percent), "counted-pairs")
    wanted = counted.select(F.explode(F.array("a", "b")).alias("sid")).unionByName(crowded.select("sid")).distinct()
    sets = _set_arrays(df, wanted, named, width, id_col, text_col)
    links = _verified(_allowed(counted.unionByName(_hub_pairs(crowded)).distinct(), sets, percent), sets, percent)
    links = links.unionByName(_open_links(crowded, sets, materialise(rough_components(links, "a", "b"), "rough"), percent, True))
    comps = connected_components(links, "a", "b")
    more = _open_links(crowded, sets, comps, percent, False)
    if not more.isEmpty():
        comps = connected_components(comps.select(F.col("node").alias("a"), F.col("label").alias("b")).unionByName(more), "a", "b")

    full = named.join(comps.select(F.col("node").alias("sid"), "label"), "sid", "left").withColumn("label", F.coalesce("label", "sid"))
    least = full.groupBy("label").agg(F.min("least_id").alias("component_id"))
    by_set = full.join(least, "label").select("sid", "component_id")
    return docs.join(by_set, "sid", "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def shingle_representatives(df: DataFrame, width: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``df`` that name their component, with all their columns: one document of each group of links.

    Of rows that repeat an id one stays, if its id does.  Rows with a null id all stay: there is nothing
    to tell them by.  Texts are joined to the ids that go, and read once more only where ids repeat.
    """
    found = shingle_components(df, width, percent, id_col, text_col)
    gone = materialise(found.filter(F.col("doc_id") != F.col("component_id")).select(F.col("doc_id").alias(id_col)).distinct(), "near-duplicates")
    kept = df.join(gone, id_col, "left_anti").select(*df.columns)
    again = materialise(found.filter("doc_id is not null").groupBy(F.col("doc_id").alias(id_col)).count().filter("count > 1").select(id_col), "repeated-ids")
    if again.isEmpty():
        return kept
    return kept.join(again, id_col, "left_anti").select(*df.columns).unionByName(kept.join(again, id_col, "left_semi").select(*df.columns).dropDuplicates([id_col]))
