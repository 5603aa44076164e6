"""Secret scans: fixed patterns, and a guess-cost estimate for values in credential contexts.

Besides the three base patterns, a value that stands where a credential stands ("password is ...",
"pwd: ...") is judged by how many guesses it would take: dynamic programming over its positions finds
the cheapest segmentation into listed words (with case and look-alike variants), dates, repeats,
keyboard walks or sequences, and brute-force characters.  Costs are log10 of guesses.  A value whose
cheapest segmentation still costs ``min_cost`` or more is a secret; one that a person would guess
soon (``changeme``, ``qwerty2019``) is not reported.

A word costs its rank.  Words are ranked three ways and the best rank counts: a short fixed list of
passwords, the whole words of a public vocabulary file (merged first is frequent), and the corpus's own
words by the number of documents that hold them outside credentials, counted by Spark over all texts.
The corpus list is the ``words`` most frequent ones, so that its size does not grow with the corpus.
"""

from __future__ import annotations

import hashlib
import json
import math
import re
from collections import Counter
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._support import column_of, materialise, small, texts_of

ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]{14,}")
HEX = re.compile(r"[0-9a-f]{16,}")
#: A credential's name, what joins it to its value, and the value: wider than ASSIGN in each part.  Names may end
#: longer ones (DB_PASSWORD, userPwd); a bare "pass" begins a word or changes case like one, so that no compass is one.
CONTEXT = re.compile(r"""(?:pass(?:word|wd|phrase|code)|(?:(?<![a-z])pass|(?-i:(?<=[a-z])Pass|(?<=[A-Z])PASS))|pwd|secret|token|api[_-]?key|credentials?|auth[_-]?key)["']?\x20{0,3}(?::=|=>|[:=]|\bis\b)\x20{0,3}["']?([^\s"'<>]{8,})""", re.I | re.A)
#: How each name begins; where none of these stands there is no context.
STEMS = ("pass", "pwd", "secret", "token", "api", "credential", "auth")
#: Least cost of a secret: eight brute-force characters, the shortest value of CONTEXT, reach it (8 * CHAR + SEGMENT).
MIN_COST = 8.0
KINDS = ("assign", "access", "hex", "guess")

#: Words of passwords and credential samples, most common first.
WORDS = (
    "password", "qwerty", "admin", "welcome", "letmein", "monkey", "dragon", "master", "login", "princess", "football", "shadow", "sunshine", "baseball",
    "iloveyou", "trustno", "superman", "batman", "hello", "freedom", "whatever", "secret", "pass", "test", "user", "guest", "root", "default", "change",
    "changeme", "example", "sample", "dummy", "placeholder", "your", "here", "token", "key", "api", "none", "null", "true", "false", "undefined", "redacted",
    "demo", "temp", "access", "system", "server", "database", "oracle", "mysql", "postgres", "service", "account", "private", "public", "client", "summer",
    "winter", "spring", "autumn", "monday", "friday", "january", "march", "april", "june", "july", "august", "october", "december", "london", "berlin", "paris",
    "apple", "google", "computer", "internet", "company", "office", "manager", "security", "please", "thank", "love", "family", "michael", "jordan", "thomas",
    "robert", "daniel", "andrew", "ashley", "jessica", "charlie", "ginger", "pepper", "cookie", "cheese", "flower", "summer", "hunter", "killer", "soccer",
    "hockey", "tigger", "buster", "harley", "ranger", "george", "silver", "golden", "orange", "purple", "yellow", "black", "white", "green", "with", "that",
    "this", "from", "have", "will", "what", "when", "where", "which", "should", "would", "could", "about", "there", "their", "word", "phrase", "string",
    "value", "enter", "type", "insert", "forgot", "reset", "expired", "required", "invalid", "missing", "empty", "hidden", "correct", "horse", "battery", "staple",
)
#: Rows whose neighbours make a walk, and look-alikes of letters.
WALKS = ("1234567890", "qwertyuiop", "asdfghjkl", "zxcvbnm", "qwertzuiop", "yxcvbnm", "azertyuiop", "abcdefghijklmnopqrstuvwxyz", "1qaz2wsx3edc4rfv5tgb6yhn7ujm")
ALIKE = str.maketrans("@43!10$57", "aaeiiosst")

#: Lengths of words, how many of the corpus's words are ranked, and the least documents that must hold one.
SHORTEST, LONGEST, CORPUS_WORDS, LEAST_DOCS = 3, 24, 30_000, 3
#: Different words that a task counts at a time.
COUNTED_WORDS = 500_000
#: Groups in which the most frequent words are looked for side by side.
WORD_GROUPS = 64
_WORD = re.compile(r"[^\W\d_]{%d,}" % SHORTEST)
_RANK = {w: k + 1 for k, w in reversed(list(enumerate(dict.fromkeys(WORDS))))}
_NEXT = {a + b for row in WALKS for line in (row, row[::-1]) for a, b in zip(line, line[1:])}
_DATE = re.compile(r"(?:19|20)\d\d[-/._]?(?:0[1-9]|1[0-2])[-/._]?(?:0[1-9]|[12]\d|3[01])|(?:0[1-9]|[12]\d|3[01])[-/._]?(?:0[1-9]|1[0-2])[-/._]?(?:19|20)\d\d|(?:0[1-9]|1[0-2])[-/._]?(?:0[1-9]|[12]\d|3[01])[-/._]?(?:19|20)\d\d|(?:19|20)\d\d", re.A)
#: Cost of one more segment, of a brute-force character, and the reach of a segment: a longer repeat or walk is
#: several segments, so that a value is judged in time proportional to its length.
SEGMENT, CHAR, REACH = 0.3, 1.0, 64


def segments(value: str, at: int, low: str, alike: str, ranks: dict[str, int] | None = None) -> Iterator[tuple[int, float, str]]:
    """(end, cost, kind) of what can begin at ``at``, brute force apart."""
    ranks = _RANK if ranks is None else ranks
    for end in range(at + SHORTEST, min(len(value), at + LONGEST) + 1):
        word, rank = low[at:end], None
        extra = 0.0
        if (rank := ranks.get(word)) is None and word != alike[at:end] and (rank := ranks.get(alike[at:end])) is not None:
            extra = math.log10(2 ** sum(a != b for a, b in zip(word, alike[at:end])))
        if rank:
            upper = sum(c.isupper() for c in value[at:end])
            extra += 0.0 if not upper else math.log10(2) if upper == end - at or value[at].isupper() and upper == 1 else math.log10(max(2, math.comb(end - at, min(upper, (end - at) // 2))))
            yield end, math.log10(rank) + extra, "word"
    if found := _DATE.match(value, at):
        year = int(max(re.findall(r"(?:19|20)\d\d", found[0]) or ["2000"]))
        yield found.end(), math.log10(max(20, abs(year - 2020)) * (365 if found.end() - at > 4 else 1)) + (0.6 if re.search(r"\D", found[0]) else 0.0), "date"
    for unit in (1, 2, 3, 4):
        end = at + unit
        while end + unit <= len(value) and end - at < REACH and value[end : end + unit] == value[at : at + unit]:
            end += unit
        if end - at >= max(3, 2 * unit):
            yield end, unit * CHAR + math.log10((end - at) // unit), "repeat"
    end = at + 1
    while end < len(value) and end - at < REACH and low[end - 1 : end + 1] in _NEXT:
        end += 1
    for stop in range(at + 3, end + 1):
        yield stop, math.log10(len(WALKS) * 10) + math.log10(stop - at), "walk"


def guess_cost(value: str, enough: float = math.inf, ranks: dict[str, int] | None = None) -> float:
    """log10 of the guesses of the cheapest segmentation.  Stops early once no way can stay below ``enough``,
    and then returns a bound of at least that: costs only grow along the value."""
    low = value.lower() if len(value.lower()) == len(value) else value
    alike = low.translate(ALIKE)
    cost = [0.0] + [math.inf] * len(value)
    brute = [math.inf] * (len(value) + 1)  # cheapest way whose last segment is brute force
    for at in range(len(value)):
        here = cost[at]
        step = min(here + SEGMENT, brute[at]) + CHAR
        if step < brute[at + 1]:
            brute[at + 1] = step
            cost[at + 1] = min(cost[at + 1], step)
        for end, extra, _ in segments(value, at, low, alike, ranks):
            if here + extra + SEGMENT < cost[end]:
                cost[end] = here + extra + SEGMENT
        if enough < math.inf and at % 32 == 31 and (least := min(cost[at + 1 : at + 2 + REACH])) >= enough:
            return least
    return cost[-1]


def contexts(text: str) -> Iterator[re.Match]:
    """The matches of CONTEXT, tried only where a name can begin."""
    low, starts, at = text.lower(), [], 0
    if len(low) != len(text):
        yield from CONTEXT.finditer(text)
        return
    for stem in STEMS:
        k = low.find(stem)
        while k >= 0:
            starts.append(k)
            k = low.find(stem, k + 1)
    for k in sorted(starts):
        if k >= at and (m := CONTEXT.match(text, k)):
            yield m
            at = m.end()


def covered(start: int, end: int, spans: list[tuple[int, int, str]]) -> bool:
    """Whether sorted spans together hold all of a stretch."""
    for a, b, _ in spans:
        if a <= start < b:
            start = b
    return start >= end


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """The matches of the three fixed patterns, by start and end."""
    found = [(*m.span(), "assign") for m in ASSIGN.finditer(text) if len(m[2]) >= 12]
    found += [(*m.span(), "access") for m in ACCESS.finditer(text)] + [(*m.span(), "hex") for m in HEX.finditer(text)]
    return sorted(found)


def scan(text: str, min_cost: float = MIN_COST, ranks: dict[str, int] | None = None) -> list[tuple[int, int, str]]:
    """(start, end, kind) of a text's secrets in code points, by start, then by the order of KINDS."""
    base = base_spans(text)
    found = list(base)
    for m in contexts(text):
        start, end = m.span(1)
        end = start + len(m[1].rstrip(".,;:!?)]}"))
        if not covered(start, end, base) and end - start >= 8 and guess_cost(text[start:end], min_cost, ranks) >= min_cost:
            found.append((start, end, "guess"))
    return sorted(found, key=lambda x: (x[0], KINDS.index(x[2]), x[1]))


def plain_words(text: str) -> set[str]:
    """The text's words in lower case, those of credentials apart; longer runs of letters than LONGEST are none."""
    held = sorted([s[:2] for s in base_spans(text)] + [m.span(1) for m in contexts(text)])
    out, at = set(), 0
    for a, b in [*held, (len(text), len(text))]:
        if a > at:
            out.update(_WORD.findall(text[at:a].lower()))
        at = max(at, b)
    return out if len(max(out, key=len, default="")) <= LONGEST else {w for w in out if len(w) <= LONGEST}


def _count_words(text_col: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: Counter = Counter()

        def counted() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(list(found), pa.string()), pa.array(list(found.values()), pa.int64())], names=["word", "docs"])

        for batch in small(batches):
            for text in texts_of(batch, text_col):
                found.update(plain_words(text))
            if len(found) > COUNTED_WORDS:
                yield counted()
                found.clear()
        yield counted()

    return run


def corpus_words(df: DataFrame, text_col: str = "text", words: int = CORPUS_WORDS, least_docs: int = LEAST_DOCS) -> list[str]:
    """The ``words`` words that most documents of ``df`` hold, most frequent first, ties by word."""
    counts = df.select(text_col).mapInArrow(_count_words(text_col), "word string, docs long").groupBy("word").agg(F.sum("docs").alias("docs"))
    # The first of each of a fixed number of groups, then the first of these: neither task nor driver grows with the corpus.
    group = Window.partitionBy(F.pmod(F.xxhash64("word"), F.lit(WORD_GROUPS))).orderBy(F.desc("docs"), "word")
    first = counts.filter(F.col("docs") >= least_docs).withColumn("place", F.row_number().over(group)).filter(F.col("place") <= words)
    return [r["word"] for r in materialise(first.select("word", "docs").orderBy(F.desc("docs"), "word").limit(words), "words").orderBy(F.desc("docs"), "word").collect()]


def vocabulary_words(path: str) -> list[str]:
    """The tokens of a byte-level vocabulary file that begin a word and are plain letters, by id."""
    with open(path, encoding="utf-8") as f:
        vocab = json.load(f)["model"]["vocab"]
    begins = [t[1:].lower() for t, _ in sorted(vocab.items(), key=lambda x: x[1]) if t[:1] == "\u0120"]
    return [w for w in dict.fromkeys(begins) if w.isascii() and w.isalpha() and SHORTEST <= len(w) <= LONGEST]


def word_ranks(*lists: Iterable[str]) -> dict[str, int]:
    """Each word's best rank (from 1) over lists in order of frequency."""
    out: dict[str, int] = {}
    for words in lists:
        for k, w in enumerate(dict.fromkeys(words)):
            out[w] = min(k + 1, out.get(w, k + 1))
    return out


def _ranks(df: DataFrame, text_col: str, words: int, vocabulary: str | None):  # noqa: ANN202
    """The ranks as a broadcast: at most ``words`` of the corpus and the file's, whatever the size of ``df``."""
    lists = [WORDS, vocabulary_words(vocabulary) if vocabulary else [], corpus_words(df, text_col, words) if words else []]
    return df.sparkSession.sparkContext.broadcast(word_ranks(*lists))


def listed(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{kind}:{a}:{b}" for a, b, kind in spans)


def redact(text: str, spans: list[tuple[int, int, str]], mark: str = "[secret]") -> str:
    """The text with each span, or run of overlapping spans, replaced by the mark."""
    out, at = [], 0
    for a, b, _ in spans:
        if a >= at:
            out += [text[at:a], mark]
        at = max(at, b)
    return "".join(out) + text[at:]


def secret_spans(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_cost: float = MIN_COST, words: int = CORPUS_WORDS, vocabulary: str | None = None) -> DataFrame:
    """One row per row of ``df``: id, n_assign, n_access, n_hex, n_guess, base_sha256, spans.

    Spans are ``kind:start:end`` over the whole text, a null text as the empty one; a document without
    secrets has counts of zero, an empty ``spans`` and the digest of the empty string.  Texts and values of
    any length are scanned whole; null ids pass, repeated rows are judged each time, an empty table gives
    no rows, other columns are not read.  Two scans: words are counted, then texts are judged in place.
    """
    shared = _ranks(df, text_col, words, vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small(batches):
            found = [scan(t, min_cost, shared.value) for t in texts_of(batch, text_col)]
            count = lambda kind: pa.array([sum(s[2] == kind for s in f) for f in found], pa.int64())  # noqa: E731, B023
            yield pa.RecordBatch.from_arrays(
                [column_of(batch, id_col).cast(pa.int64()), *map(count, KINDS), pa.array([hashlib.sha256(listed([s for s in f if s[2] != "guess"]).encode()).hexdigest() for f in found], pa.string()), pa.array([listed(f) for f in found], pa.string())],
                names=[id_col, *(f"n_{k}" for k in KINDS), "base_sha256", "spans"],
            )

    return df.select(id_col, text_col).mapInArrow(run, f"{id_col} long, n_assign long, n_access long, n_hex long, n_guess long, base_sha256 string, spans string")


def redact_secrets(df: DataFrame, text_col: str = "text", min_cost: float = MIN_COST, words: int = CORPUS_WORDS, vocabulary: str | None = None) -> DataFrame:
    """``df`` with its secrets replaced in the text; every row, column and null stays, whatever the columns' names.

    Cases are as in ``secret_spans``: repeated rows are redacted alike, an empty table stays empty."""
    shared = _ranks(df, text_col, words, vocabulary)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small(batches):
            at = batch.schema.get_field_index(text_col)
            texts = [t if not t else redact(t, s) if (s := scan(t, min_cost, shared.value)) else t for t in batch.column(at).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(texts, pa.string()) if k == at else c for k, c in enumerate(batch.columns)], names=batch.schema.names)

    return df.mapInArrow(run, df.schema)
