"""Quality classifier: per-document perplexity under an interpolated modified Kneser-Ney model.

The model is over characters, folded to ``SYMBOLS`` classes (letters, case, digits, each common mark;
letters beyond a to z in hashed classes of their own), with n-grams of ``ORDER``; one model per language,
and a pooled one for languages with too few trusted documents.  It is trained on all trusted documents
(labelled good).  n-gram counts are hash-sharded tables: continuation counts, discounts, backoff weights
and interpolated probabilities come from aggregations and joins of these shards.

Perplexities are a join of counts with the shards as well; no task and not the driver sees a whole table.
Where texts are read, a chunk of documents of one language becomes lists - each n-gram with the documents
that hold it and how often - cut into ``SHARDS`` by the symbol before the last one.  All that an n-gram
needs (its probability, the shorter ones, the weights of their contexts) lies in the same shard of the
language's table, so a list meets its probabilities in one join by shard and sums per document are all that
goes on.  Parts of the corpus are joined side by side (``GROUP_CHARS`` characters a group), each with its copy
of the shards, so a join task is bounded however large the corpus or a language is.

A document is rejected when its perplexity under its language's model exceeds its language's threshold.
The pooled model and threshold stand in only for languages without their own, and for null languages.
Thresholds are quantiles over all documents labelled trusted, with some slack.  Perplexities of short
texts scatter, so they are drawn to the language's median as if ``PRIOR_CHARS`` more characters had it.
"""

from __future__ import annotations

import functools
import math
import unicodedata
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ._support import column_of, matching, materialise, small, texts_of

ORDER, SYMBOLS = 4, 1024
POOLED = "*"
#: The least trusted documents for a language's own model.
LEAST_DOCS = 30
#: Languages whose counts a task holds at a time; more are handed on in between.
COUNTED_LANGS = 8
#: Shards of a language's table, and characters of the corpus that share a copy of them.
SHARDS, GROUP_CHARS = 16, 1 << 29
#: A chunk: at most so many documents, and closed once it has so many characters; and characters taken at a time.
CHUNK_DOCS, CHUNK_CHARS, SLICE = 1024, 1 << 21, 1 << 20
#: Quantile of the trusted documents' log perplexity, and the slack over it (in log perplexity).
QUANTILE, SLACK = 0.99, 0.1
PRIOR_CHARS = 40
#: First and last class of letters beyond a to z; the class after them is everything else.
_LETTERS = (41, SYMBOLS - 2)


def _letter_class(points):  # noqa: ANN001, ANN202
    return _LETTERS[0] + points * 2654435761 % 2**32 // 2**16 % (_LETTERS[1] - _LETTERS[0] + 1)


@functools.lru_cache(1)
def symbol_table() -> np.ndarray:
    """Symbol of every code point below 0x20000; those above are told apart by ``symbols_of``."""
    out = np.full(0x20000, SYMBOLS - 1, np.uint16)
    single = {c: 31 + k for k, c in enumerate(".,!#$%&*|")}
    for code in range(0x20000):
        c = chr(code)
        kind = unicodedata.category(c)
        if c == "\n":
            out[code] = 2
        elif c.isspace():
            out[code] = 1
        elif "a" <= c <= "z":
            out[code] = 3 + code - 97
        elif kind in ("Lu", "Lt"):
            out[code] = 29
        elif kind[0] == "N":
            out[code] = 30
        elif c in single:
            out[code] = single[c]
        elif kind[0] in "PS":
            out[code] = 40
        elif kind[0] in "LM":
            out[code] = _letter_class(code)
    return out


def symbols_of(text: str) -> np.ndarray:
    """The text's symbols; from 0x20000 on (rare ideographs) all code points count as letters, in hashed classes."""
    points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    symbols = symbol_table()[np.minimum(points, 0x1FFFF)].astype(np.int64)
    if len(high := np.nonzero(points >= 0x20000)[0]):
        symbols[high] = _letter_class(points[high].astype(np.uint64))
    return symbols


def _codes(symbols: np.ndarray) -> np.ndarray:
    code = symbols[: len(symbols) - ORDER + 1].copy()
    for k in range(1, ORDER):
        code *= SYMBOLS
        code += symbols[k : len(symbols) - ORDER + 1 + k]
    return code


def grams(text: str) -> np.ndarray:
    """Codes of the text's n-grams, one per character: the symbols before it (0 before the start) and itself."""
    return _codes(np.concatenate([np.zeros(ORDER - 1, np.int64), symbols_of(text)]))


def sliced_grams(text: str) -> Iterator[np.ndarray]:
    """``grams`` in runs, so that a very long text does not become one array."""
    before = np.zeros(ORDER - 1, np.int64)
    for at in range(0, len(text), SLICE):
        symbols = np.concatenate([before, symbols_of(text[at : at + SLICE])])
        yield _codes(symbols)
        before = symbols[len(symbols) - ORDER + 1 :]


def _folded(codes: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    code, at = np.unique(np.concatenate(codes), return_inverse=True)
    return code, np.bincount(at, np.concatenate(counts), minlength=len(code)).astype(np.int64)


def _counted(found: dict[str, tuple[list, list]]) -> Iterator[pa.RecordBatch]:
    for lang, kept in found.items():
        code, n = _folded(*kept)
        yield pa.RecordBatch.from_arrays([pa.array([lang] * len(code), pa.string()), pa.array(code, pa.int64()), pa.array(n, pa.int64())], names=["lang", "gram", "n"])


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    found: dict[str, tuple[list, list]] = {}
    held = 0
    for batch in small(batches):
        for lang, text in zip(column_of(batch, "lang").to_pylist(), texts_of(batch)):
            if lang not in found and len(found) == COUNTED_LANGS:
                yield from _counted(found)
                found.clear()
            for run in sliced_grams(text):
                code, n = np.unique(run, return_counts=True)
                kept = found.setdefault(lang, ([], []))
                kept[0].append(code)
                kept[1].append(n)
                held += len(code)
                if held > 4 * SLICE:  # folded where it pays, handed on where it does not
                    held = 0
                    for name, old in found.items():
                        found[name] = tuple([x] for x in _folded(*old))
                        held += len(found[name][0][0])
                    if held > 2 * SLICE:
                        yield from _counted(found)
                        found.clear()
                        held = 0
    yield from _counted(found)


def train(trusted: DataFrame, languages: DataFrame | None = None) -> DataFrame:
    """(lang, order, gram, logp, back): interpolated log probabilities of seen n-grams, and with ``logp`` null
    the log backoff weights of seen contexts (``gram`` is then the context, of ``order`` - 1 symbols).  With
    ``languages`` (one column), others are only in the pooled model."""
    counts = trusted.select("lang", "text").mapInArrow(_count, "lang string, gram long, n long")
    counts = materialise(counts.groupBy("lang", "gram").agg(F.sum("n").alias("n")), "gram-counts")
    own = counts if languages is None else counts.join(F.broadcast(languages), "lang", "left_semi")  # one row a language
    level = materialise(own.unionByName(counts.groupBy(F.lit(POOLED).alias("lang"), "gram").agg(F.sum("n").alias("n"))), "gram-counts")
    levels = {ORDER: level}
    for k in range(ORDER - 1, 0, -1):  # how many different symbols come before the shorter n-gram
        levels[k] = materialise(levels[k + 1].groupBy("lang", (F.col("gram") % SYMBOLS**k).alias("gram")).agg(F.count("*").alias("n")), "gram-counts")
    lower: DataFrame | None = None
    tables = []
    for k in range(1, ORDER + 1):
        each = levels[k].withColumn("context", F.floor(F.col("gram") / SYMBOLS))
        of = each.groupBy("lang").agg(*(F.count_if(F.col("n") == c).cast("double").alias(f"n{c}") for c in range(1, 5)))
        y = F.try_divide(F.col("n1"), F.col("n1") + 2 * F.col("n2"))

        def discount(c: int) -> Column:
            """The estimate from the counts of counts; a usual value where they are too thin for it."""
            value = c - (c + 1) * y * F.try_divide(F.col(f"n{c + 1}"), F.col(f"n{c}"))
            return F.when(value.isNull(), 0.75).otherwise(F.greatest(F.lit(0.05), F.least(F.lit(float(c)), value)))

        of = of.select("lang", *(discount(c).alias(f"d{c}") for c in (1, 2, 3)))
        context = each.groupBy("lang", "context").agg(F.sum("n").alias("total"), *(F.count_if(F.col("n") >= c if c == 3 else F.col("n") == c).alias(f"k{c}") for c in (1, 2, 3)))
        context = context.join(of, "lang").withColumn("back", (F.col("d1") * F.col("k1") + F.col("d2") * F.col("k2") + F.col("d3") * F.col("k3")) / F.col("total"))
        context = materialise(context, "gram-contexts")
        off = F.when(F.col("n") == 1, F.col("d1")).when(F.col("n") == 2, F.col("d2")).otherwise(F.col("d3"))
        seen = each.join(context, ["lang", "context"]).withColumn("own", (F.col("n") - off) / F.col("total")).withColumn("suffix", F.col("gram") % SYMBOLS ** (k - 1))
        if lower is None:
            seen = seen.withColumn("p", F.col("own") + F.col("back") / SYMBOLS)
        else:
            seen = seen.join(lower.select("lang", F.col("gram").alias("suffix"), F.col("p").alias("below")), ["lang", "suffix"]).withColumn("p", F.col("own") + F.col("back") * F.col("below"))
        lower = materialise(seen.select("lang", "gram", "p"), "gram-probabilities")
        tables.append(lower.select("lang", F.lit(k).alias("order"), "gram", F.log("p").alias("logp"), F.lit(None).cast("double").alias("back")))
        tables.append(context.select("lang", F.lit(k).alias("order"), F.col("context").alias("gram"), F.lit(None).cast("double").alias("logp"), F.log("back").alias("back")))
    return functools.reduce(DataFrame.unionByName, tables)


#: The tables of one model, or of one shard of it: order -> (n-grams, log probabilities), order -> (contexts, log weights).
Tables = tuple[dict[int, tuple[np.ndarray, np.ndarray]], dict[int, tuple[np.ndarray, np.ndarray]]]


def tables_of(frame: pd.DataFrame) -> Tables:
    """From rows of ``train`` of one language."""
    out: Tables = ({}, {})
    for k in range(1, ORDER + 1):
        for which, part in enumerate((frame[(frame["order"] == k) & frame["logp"].notna()], frame[(frame["order"] == k) & frame["logp"].isna()])):
            part = part.sort_values("gram")
            out[which][k] = (part["gram"].to_numpy(np.int64), part["back" if which else "logp"].to_numpy(np.float32))
    return out


def log_probabilities(tables: Tables, codes: np.ndarray) -> np.ndarray:
    """Of n-grams: from the longest that was seen, with the weights of the contexts above it."""
    out, open_ = np.zeros(len(codes)), np.arange(len(codes))
    for k in range(ORDER, 0, -1):
        gram = codes[open_] % SYMBOLS**k
        known, value = tables[0][k]
        at = np.minimum(np.searchsorted(known, gram), max(0, len(known) - 1))
        hit = known[at] == gram if len(known) else np.zeros(len(gram), bool)
        out[open_[hit]] += value[at[hit]] if len(known) else 0.0
        open_, context = open_[~hit], gram[~hit] // SYMBOLS
        known, value = tables[1][k]
        if len(known) and len(open_):
            at = np.minimum(np.searchsorted(known, context), len(known) - 1)
            out[open_] += np.where(known[at] == context, value[at], 0.0)
    out[open_] -= math.log(SYMBOLS)
    return out


def _frozen(arrays: list[np.ndarray]) -> bytes:
    """Arrays one after the other, each behind its length, compressed."""
    return pa.compress(b"".join(len(a).to_bytes(8, "little") + a.tobytes() for a in arrays), codec="zstd", asbytes=True)


def _thawed(raw: bytes, size: int, kinds: list[str]) -> list[np.ndarray]:
    data, at, out = pa.decompress(raw, decompressed_size=size, codec="zstd", asbytes=True), 0, []
    for kind in kinds:
        n = int.from_bytes(data[at : at + 8], "little")
        out.append(np.frombuffer(data, kind, n, at + 8))
        at += 8 + n * np.dtype(kind).itemsize
    return out


#: What meets in a join task: ``kind`` 0 is a shard of a language's table, 1 the lists of a chunk, 2 a chunk's
#: documents, which only pass through (their ids, marks and numbers of characters).
JOINED = "chunk long, shard int, kind int, lang string, docs int, size long, body binary, ids array<long>, marks array<string>, n array<long>"
_TABLE, _LISTS = ["<i8", "<f4"] * (2 * ORDER), ["<i8", "<u2", "<u1", "<u1", "<u1", "<i8"]


def sharded_tables(rows: DataFrame, groups: int) -> DataFrame:
    """Rows of ``train`` as one record per language and shard, a copy for each group.  Single symbols and the empty
    context go to every shard; longer ones to that of the symbol before the last."""
    before = F.when(F.col("logp").isNotNull(), F.floor(F.col("gram") / SYMBOLS)).otherwise(F.col("gram")) % SYMBOLS
    every = F.sequence(F.lit(0), F.lit(SHARDS - 1))
    placed = rows.withColumn("shard", F.explode(F.when(F.col("order") == 1, every).otherwise(F.array((before % SHARDS).cast("int")))))

    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        tables = tables_of(pdf)
        arrays = [a for which in tables for k in range(1, ORDER + 1) for a in which[k]]
        return pd.DataFrame({"shard": [pdf["shard"].iloc[0]], "lang": [pdf["lang"].iloc[0]], "size": [sum(8 + a.nbytes for a in arrays)], "body": [_frozen(arrays)]})

    packed = materialise(placed.groupBy("lang", "shard").applyInPandas(pack, "shard int, lang string, size long, body binary"), "model-shards")
    none = [F.lit(None).cast(t).alias(c) for c, t in (("ids", "array<long>"), ("marks", "array<string>"), ("n", "array<long>"))]
    every = F.explode(F.sequence(F.lit(0), F.lit(groups - 1))).alias("group")
    return packed.select(every, F.lit(-1).cast("long").alias("chunk"), "shard", F.lit(0).alias("kind"), "lang", F.lit(0).alias("docs"), "size", "body", *none)


def _lists(id_col: str):
    names = [c.split()[0] for c in JOINED.split(", ")]
    kinds = [pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.int32(), pa.int64(), pa.binary(), pa.list_(pa.int64()), pa.list_(pa.string()), pa.list_(pa.int64())]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        open_: dict[str | None, dict[str, list]] = {}
        chunk = part << 32

        def closed(lang: str | None) -> pa.RecordBatch:
            nonlocal chunk
            now, rows = open_.pop(lang), []
            rows.append((chunk, chunk % SHARDS, 2, lang, len(now["ids"]), 0, None, now["ids"], now["marks"], now["n"]))
            key, times = np.concatenate([k for k, _ in now["keys"]] or [np.zeros(0, np.int64)]), np.concatenate([t for _, t in now["keys"]] or [np.zeros(0, np.int64)])
            if len(key):
                key, at = np.unique(key, return_inverse=True)
                times = np.bincount(at, times, minlength=len(key)).astype(np.int64)
            gram, doc = key // CHUNK_DOCS, (key % CHUNK_DOCS).astype(np.uint16)
            shard = gram // SYMBOLS % SYMBOLS % SHARDS
            for k in np.unique(shard):
                mine = shard == k
                g, first, each = np.unique(gram[mine], return_index=True, return_counts=True)
                d, t = doc[mine], times[mine]
                d = np.diff(d, prepend=np.uint16(0))  # steps from document to document of an n-gram
                d[first] = doc[mine][first]
                arrays = [np.diff(g, prepend=0), each.astype(np.uint16), (d & 255).astype(np.uint8), (d >> 8).astype(np.uint8), np.minimum(t, 255).astype(np.uint8), t[t >= 255]]
                rows.append((chunk, int(k), 1, lang, len(now["ids"]), sum(8 + a.nbytes for a in arrays), _frozen(arrays), None, None, None))
            chunk += 1
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=names)

        for batch in small(batches):
            for id_, mark, lang, text in zip(*(column_of(batch, c).to_pylist() for c in (id_col, "mark", "lang")), texts_of(batch)):
                now = open_.setdefault(lang, {"ids": [], "marks": [], "n": [], "keys": [], "chars": 0})
                doc = len(now["ids"])
                for codes in sliced_grams(text):
                    now["keys"].append(np.unique(codes * CHUNK_DOCS + doc, return_counts=True))
                now["ids"].append(id_)
                now["marks"].append(mark)
                now["n"].append(len(text))
                now["chars"] += len(text)
                if doc + 1 == CHUNK_DOCS or now["chars"] >= CHUNK_CHARS:
                    yield closed(lang)
                elif len(open_) > 1 and sum(o["chars"] for o in open_.values()) > 4 * CHUNK_CHARS:
                    yield closed(max(open_, key=lambda x: open_[x]["chars"]))
        for lang in list(open_):
            yield closed(lang)

    return run


#: A chunk's documents (``shard`` null), or the sums of one of its shards.
SUMMED = "chunk long, shard int, lang string, ids array<long>, marks array<string>, n array<long>, own binary, pooled binary"


def _joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted by group, shard and kind: tables, then lists.  Sums of log probabilities per chunk and document, and the
    chunks' documents as they came."""
    at, tables = None, {}
    kinds = [pa.int64(), pa.int32(), pa.string(), pa.list_(pa.int64()), pa.list_(pa.string()), pa.list_(pa.int64()), pa.binary(), pa.binary()]
    for batch in batches:
        out: list[tuple] = []
        for row in range(batch.num_rows):
            group, chunk, shard, kind, lang, docs, size, body, ids, marks, n = (c[row].as_py() for c in batch.columns)
            if (group, shard) != at:
                at, tables = (group, shard), {}
            if kind == 2:
                out.append((chunk, None, lang, ids, marks, n, None, None))
                continue
            if kind == 0:
                found = _thawed(body, size, _TABLE)
                tables[lang] = tuple({k: (found[(which * ORDER + k - 1) * 2], found[(which * ORDER + k - 1) * 2 + 1]) for k in range(1, ORDER + 1)} for which in (0, 1))
                continue
            gap, each, low, high, times, over = _thawed(body, size, _LISTS)
            gram, step, times = np.cumsum(gap), low.astype(np.int64) + 256 * high.astype(np.int64), times.astype(np.int64)
            first = np.cumsum(each.astype(np.int64)) - each
            doc = np.cumsum(step)
            doc -= np.repeat(doc[first] - step[first], each)
            times[times == 255] = over
            sums = []
            for name in ((lang, POOLED) if lang in tables and lang != POOLED else (POOLED,)):
                sums.append(np.bincount(doc, np.repeat(log_probabilities(tables[name], gram), each) * times, minlength=docs))
            out.append((chunk, shard, None, None, None, None, sums[0].tobytes(), sums[-1].tobytes()))
        yield pa.RecordBatch.from_arrays([pa.array([o[k] for o in out], t) for k, t in enumerate(kinds)], names=[c.split()[0] for c in SUMMED.split(", ")])


def _summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted by chunk, its documents first: a row per document."""
    names = ["id", "mark", "lang", "n_chars", "own", "pooled"]
    kinds = [pa.int64(), pa.string(), pa.string(), pa.int64(), pa.float64(), pa.float64()]
    now: dict | None = None

    def finished(now: dict) -> pa.RecordBatch:
        n = np.array(now["n"], np.int64)
        some = n > 0
        values = [pa.array(np.divide(-now[c], n, out=np.zeros(len(n)), where=some), mask=~some) for c in ("own", "pooled")]
        return pa.RecordBatch.from_arrays([pa.array(now["ids"], kinds[0]), pa.array(now["marks"], kinds[1]), pa.array([now["lang"]] * len(n), kinds[2]), pa.array(n), *values], names=names)

    for batch in batches:
        for row in batch.to_pylist():
            if row["shard"] is None:
                if now:
                    yield finished(now)
                now = {**row, "own": np.zeros(len(row["ids"])), "pooled": np.zeros(len(row["ids"]))}
            else:
                for c in ("own", "pooled"):
                    now[c] += np.frombuffer(row[c])
    if now:
        yield finished(now)


def trusted_rows(labels: DataFrame) -> Column:
    return (F.col("quality") == 1) & (F.coalesce("toxic", F.lit(0)) == 0)


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The model as rows of ``train``, from all trusted documents; languages with too few of them are only in the pool."""
    good = labels.filter(trusted_rows(labels)).select(F.col("doc_id").alias("_id")).filter("_id is not null").distinct()
    good = materialise(good, "trusted-ids")
    texts = docs.select(F.col(id_col).alias("_id"), F.coalesce("lang", F.lit("")).alias("lang"), F.col(text_col).alias("text")).filter("length(text) > 0")
    enough = docs.select(F.col(id_col).alias("_id"), F.coalesce("lang", F.lit("")).alias("lang")).filter(F.length(text_col) > 0).join(good, "_id", "left_semi").groupBy("lang").count()
    enough = materialise(enough.filter(F.col("count") >= LEAST_DOCS).select("lang"), "languages")  # one row a language
    return materialise(train(matching(texts, "_id", good).select("lang", "text"), enough), "model")


SCORES = "id long, mark string, lang string, n_chars long, own double, pooled double"


def perplexities(docs: DataFrame, model: DataFrame, id_col: str, text_col: str, mark: Column | None = None) -> DataFrame:
    """Log perplexity of every row of ``docs`` under its language's model (the pooled one without) and the pooled model:
    columns of ``SCORES``; null for empty texts.  Only counts and sums are shuffled."""
    rows = docs.select(F.col(id_col).cast("long").alias("id"), (F.lit(None).cast("string") if mark is None else mark).alias("mark"), "lang", F.col(text_col).alias("text"))
    groups = max(1, -(-(docs.agg(F.sum(F.length(text_col))).first()[0] or 0) // GROUP_CHARS))
    lists = rows.mapInArrow(_lists("id"), JOINED).select(F.pmod(F.xxhash64("chunk"), F.lit(groups)).cast("int").alias("group"), "*")
    both = lists.unionByName(sharded_tables(model, groups))
    sums = both.repartition("group", "shard").sortWithinPartitions("group", "shard", "kind", "chunk").mapInArrow(_joined, SUMMED)
    return materialise(sums.repartition("chunk").sortWithinPartitions("chunk", F.col("shard").asc_nulls_first()).mapInArrow(_summed, SCORES), "perplexities")


def thresholds(scored: DataFrame, labels: DataFrame, quantile: float = QUANTILE, slack: float = SLACK) -> DataFrame:
    """(lang, middle, most): median and threshold of the log perplexity over all scored trusted documents, under
    the language's model; the row of ``POOLED`` is under the pooled model and over all languages."""
    good = labels.filter(trusted_rows(labels)).select(F.col("doc_id").alias("id")).distinct()
    known = scored.filter("own is not null").join(good, "id")
    each = known.filter("lang is not null").select("lang", "n_chars", F.col("own").alias("value"))
    each = materialise(each.unionByName(known.select(F.lit(POOLED).alias("lang"), "n_chars", F.col("pooled").alias("value"))), "trusted-scores")
    middle = each.groupBy("lang").agg(F.percentile_approx("value", 0.5, 10_000).alias("middle"), F.count("*").alias("n"))
    # One row a language: broadcast, or the documents of a common language would meet in one task.
    drawn = each.join(F.broadcast(middle), "lang").withColumn("drawn", (F.col("value") * F.col("n_chars") + F.col("middle") * PRIOR_CHARS) / (F.col("n_chars") + PRIOR_CHARS))
    most = drawn.groupBy("lang", "middle", "n").agg((F.percentile_approx("drawn", quantile, 10_000) + slack).alias("most"))
    return most.filter((F.col("n") >= LEAST_DOCS) | (F.col("lang") == POOLED)).drop("n")


class Verdict:
    """Judges log perplexities by the thresholds of all languages."""

    def __init__(self, limits: dict[str, tuple[float, float]]):
        self.limits = limits

    def one(self, lang: str, n: int, value: float) -> bool:
        middle, most = self.limits[lang]
        return (value * n + middle * PRIOR_CHARS) / (n + PRIOR_CHARS) <= most

    def keep(self, lang: str | None, n: int, own: float | None, pooled: float | None) -> bool:
        if own is None or pooled is None:
            return False
        return self.one(lang, n, own) if lang in self.limits else self.one(POOLED, n, pooled)

    def columns(self) -> tuple[Column, Column]:
        """(threshold, keep) as expressions over the columns of ``SCORES``."""
        judged = lambda value, middle, most: (value * F.col("n_chars") + middle * PRIOR_CHARS) / (F.col("n_chars") + PRIOR_CHARS) <= most
        value, (middle, most) = F.col("pooled"), (F.lit(x) for x in self.limits[POOLED])
        for lang, (a, b) in sorted(self.limits.items()):
            same = F.col("lang") == lang  # null languages fall through to the pooled model
            value, middle, most = F.when(same, F.col("own")).otherwise(value), F.when(same, F.lit(a)).otherwise(middle), F.when(same, F.lit(b)).otherwise(most)
        return F.exp(most), F.coalesce(judged(value, middle, most), F.lit(False))


def _judged(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, mark: Column | None = None) -> tuple[DataFrame, Verdict] | None:
    """The scores of all documents and the verdict on them; None without any trusted document."""
    model = fit(docs, labels, id_col, text_col)
    if model.isEmpty():
        return None
    scored = perplexities(docs, model, id_col, text_col, mark)
    limits = {r["lang"]: (r["middle"], r["most"]) for r in thresholds(scored, labels).collect()}  # one row per language
    return (scored, Verdict(limits)) if POOLED in limits else None


def quality_scores(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``docs``: id, lang, perplexity, pooled_perplexity, threshold, keep.

    A null or empty text has no perplexity and is rejected; a null language is judged by the pooled model.
    Labels may repeat and may name unknown documents; repeated rows are each judged; texts of any length
    are scored whole.  Without any trusted document there is no model, and every document with a text is
    kept with null figures.  An empty table gives no rows; other columns are not read.
    """
    found = _judged(docs, labels, id_col, text_col)
    if found is None:
        return docs.select(id_col, "lang", *(F.lit(None).cast("double").alias(c) for c in ("perplexity", "pooled_perplexity", "threshold")), F.coalesce(F.length(text_col) > 0, F.lit(False)).alias("keep"))
    scored, (threshold, keep) = found[0], found[1].columns()
    return scored.select(F.col("id").alias(id_col), "lang", F.exp("own").alias("perplexity"), F.exp("pooled").alias("pooled_perplexity"), threshold.alias("threshold"), keep.alias("keep"))


def quality_filter(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that ``quality_scores`` keeps, with all their columns, whatever these are called.

    A verdict depends on language and text alone, so rows are joined to the digests of the rejected ones; nulls,
    repeated rows, empty tables and missing labels are as in ``quality_scores``."""
    mark = F.md5(F.concat(F.coalesce(F.concat(F.lit("="), F.col("lang")), F.lit("")), F.lit("\n"), F.coalesce(F.col(text_col), F.lit(""))))
    found = _judged(docs, labels, id_col, text_col, mark)
    if found is None:
        return docs.filter(F.length(text_col) > 0)
    rejected = materialise(found[0].filter(~found[1].columns()[1]).select("mark").distinct(), "rejected")
    row = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row")
    return matching(docs.filter(F.length(text_col) > 0).select(row, mark.alias("mark")), "mark", rejected, anti=True).select("row.*")
