"""Best-fit packing of documents into token sequences by minimum bin slack.

A bin starts with the longest piece left; a subset-sum over bit sets then finds the fullest
combination of the available lengths for the rest of the bin, and the combination is removed.  Only
how many pieces have each length matters for that, and there are at most ``capacity`` lengths: the
counts are all that the planner sees, and a combination is removed as many times at once as the counts
allow, so planning takes the same time for a thousand pieces and for 10**12.

Texts are tokenised once, where they are read; only (id, piece, length, checksum) goes on.  Pieces are
numbered within their length by hash buckets (bucket counts give the offsets), so a length that very
many pieces share is not one sort; a piece's number then says which sequence, and where in it.
"""

from __future__ import annotations

import functools
import json
import os
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._support import column_of, materialise, small, texts_of
from .token_counts import PreTokenCounter, _byte_letters

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
#: Pieces of one length that are numbered by one sort.
BUCKET_PIECES = 100_000


class IdEncoder:
    """Token ids as the library of the vocabulary file gives them.

    If ids follow the order of merges (then they serve as ranks), a plain byte-level vocabulary is run by
    the faster BPE library on the same vocabulary; any other file is left to its own library, and so is a
    text that the faster one refuses (its pattern keeps a stack for each character of white space).
    """

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            settings = json.load(f)
        self.path, self.fast = path, None
        model, pre = settings["model"], settings["pre_tokenizer"] or {}
        vocab = model.get("vocab", {})
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model.get("merges", [])]
        made = [vocab.get(a + b) for a, b in merges]
        plain = (model.get("type"), pre.get("type"), pre.get("add_prefix_space"), pre.get("use_regex"), settings["normalizer"]) == ("BPE", "ByteLevel", False, True, None)
        if plain and not model.get("ignore_merges") and None not in made and made == sorted(made) and len(vocab) == 256 + len(made):
            import tiktoken

            back = {c: b for b, c in _byte_letters().items()}
            special = {t["content"]: t["id"] for t in settings["added_tokens"]}
            self.fast = tiktoken.Encoding("own", pat_str=PreTokenCounter.PATTERN, mergeable_ranks={bytes(back[c] for c in t): i for t, i in vocab.items()}, special_tokens=special)

    @functools.cached_property
    def own(self):  # noqa: ANN202
        from tokenizers import Tokenizer

        found = Tokenizer.from_file(self.path)
        found.no_truncation()
        found.no_padding()
        return found

    def ids(self, text: str) -> np.ndarray:
        if self.fast is not None:
            try:
                return self.fast.encode_to_numpy(text, allowed_special="all", disallowed_special=()).astype("<u4")
            except ValueError:  # a run of about a million white-space characters or more
                pass
        return np.array(self.own.encode(text, add_special_tokens=False).ids, "<u4")


@functools.lru_cache(2)
def encoder(path: str) -> IdEncoder:
    return IdEncoder(path)


def piece_bounds(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of ``n`` tokens: whole ones, and a first one that may be shorter."""
    if n <= capacity:
        return [(0, n)]
    first = n % capacity or capacity
    return [(0, first)] + [(s, capacity) for s in range(first, n, capacity)]


def _pieces(path: str, capacity: int, end_id: int, id_col: str, text_col: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids_of = encoder(path).ids
        for batch in small(batches):
            rows: list[tuple] = []
            for doc, text in zip(column_of(batch, id_col).to_pylist(), texts_of(batch, text_col)):
                ids = np.append(ids_of(text), np.uint32(end_id)).astype("<u4")
                rows += [(doc, k, a, n, zlib.crc32(ids[a : a + n].tobytes())) for k, (a, n) in enumerate(piece_bounds(len(ids), capacity))]
            yield pa.RecordBatch.from_arrays(
                [pa.array(c, t) for c, t in zip(zip(*rows) if rows else [[]] * 5, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()))], names=["doc_id", "piece", "start", "length", "ids_crc32"]
            )

    return run


@dataclass(frozen=True)
class Combination:
    """``times`` bins, each with ``use`` [(length, pieces)], longest first."""

    times: int
    use: tuple[tuple[int, int], ...]


def fullest(counts: dict[int, int], order: list[int], room: int) -> list[tuple[int, int]]:
    """The (length, pieces) with the largest sum within ``room``; longer pieces are preferred among equal sums.
    ``order`` has the lengths in descending order.  Bit n of the set says that the sum n can be reached."""
    mask, reach, steps = (1 << room + 1) - 1, 1, []
    for length in order:
        if length > room:
            continue
        left, chunk = min(counts[length], room // length), 1
        while left > 0:
            part = min(chunk, left)
            grown = (reach | reach << length * part) & mask
            if grown != reach:
                steps.append((length, part, reach))
                reach = grown
            left -= part
            chunk *= 2
        if reach >> room & 1:
            break
    total, use = reach.bit_length() - 1, {}
    for length, part, before in reversed(steps):
        if not before >> total & 1:
            total -= length * part
            use[length] = use.get(length, 0) + part
    return sorted(use.items(), reverse=True)


def plan_bins(counts: dict[int, int], capacity: int) -> list[Combination]:
    """Empties ``counts`` (pieces by length) into bins."""
    counts = {n: c for n, c in counts.items() if c > 0}
    order = sorted(counts, reverse=True)
    out: list[Combination] = []
    while order:
        seed = order[0]
        counts[seed] -= 1
        use = dict(fullest(counts, order, capacity - seed))
        counts[seed] += 1
        use[seed] = use.get(seed, 0) + 1
        times = min(counts[n] // k for n, k in use.items())
        out.append(Combination(times, tuple(sorted(use.items(), reverse=True))))
        for n, k in use.items():
            counts[n] -= times * k
            if not counts[n]:
                del counts[n]
        order = [n for n in order if n in counts]
    return out


def _layout(plan: list[Combination]) -> dict[str, np.ndarray]:
    """For each length and run of piece numbers: where the run's sequences and offsets begin."""
    rows, base, given = [], 0, {}
    for c in plan:
        offset = 0
        for length, k in c.use:
            start = given.get(length, 0)
            rows.append((length, start, base, k, offset))
            given[length] = start + c.times * k
            offset += length * k
        base += c.times
    rows.sort()
    return dict(zip(("length", "first", "base", "each", "offset"), np.array(rows or np.zeros((0, 5)), np.int64).reshape(-1, 5).T))


def _place(layout: dict[str, np.ndarray]):
    edges = {int(n): np.nonzero(layout["length"] == n)[0] for n in np.unique(layout["length"])}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, number = (column_of(batch, c).to_numpy() for c in ("length", "number"))
            sequence, offset = np.zeros(len(length), np.int64), np.zeros(len(length), np.int64)
            for n in np.unique(length):
                at, runs = np.nonzero(length == n)[0], edges[int(n)]
                run_ = runs[np.searchsorted(layout["first"][runs], number[at], side="right") - 1]
                inner = number[at] - layout["first"][run_]
                sequence[at] = layout["base"][run_] + inner // layout["each"][run_]
                offset[at] = layout["offset"][run_] + inner % layout["each"][run_] * n
            yield pa.RecordBatch.from_arrays([*(column_of(batch, c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")), pa.array(sequence), pa.array(offset)], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return run


def packed_sequences(df: DataFrame, path: str, capacity: int = 2048, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset.

    A document is its token ids and then ``end_id``; a null or empty text is that one token.  Documents
    longer than ``capacity`` are cut into pieces of ``capacity``, of which the first may be shorter.  Null
    ids are packed like others, repeated rows are packed each time; an empty table gives no rows.  Texts of
    any length are encoded whole, runs of millions of spaces or newlines too.  Pieces of equal length are
    placed in order of hash, id, piece and checksum; other columns are not read.  Sequences are filled
    without gaps from offset 0.
    """
    pieces = materialise(df.select(id_col, text_col).mapInArrow(_pieces(path, capacity, end_id, id_col, text_col), "doc_id long, piece int, start long, length long, ids_crc32 long"), "pieces")
    counts = {r["length"]: r["count"] for r in pieces.groupBy("length").count().collect()}  # at most ``capacity`` rows
    layout = _layout(plan_bins(counts, capacity))
    buckets = max(16, -(-max(counts.values(), default=1) // BUCKET_PIECES))
    pieces = pieces.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(buckets)).cast("int"))
    before = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = pieces.groupBy("length", "bucket").count().select("length", "bucket", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("base"))
    order = Window.partitionBy("length", "bucket").orderBy("doc_id", "piece", "ids_crc32")
    numbered = pieces.withColumn("row", F.row_number().over(order) - 1).join(starts, ["length", "bucket"]).withColumn("number", F.col("base") + F.col("row"))
    return numbered.select("doc_id", "piece", "start", "length", "ids_crc32", "number").mapInArrow(
        _place(layout), "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"
    )
