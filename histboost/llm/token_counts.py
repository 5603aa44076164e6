"""Token counts of whole texts under a byte-level BPE, with a whole-token shortcut.

Offline, every string of the vocabulary that is one pre-token is given to the library alone; those
that come back as one token form the proven set.  A text is cut into pre-tokens by the tokenizer's
own pattern; proven ones count as one token without any merging, and only the rest - each distinct
string once per worker as long as its cache has room - goes through the library's merges.  A pre-token
never takes notice of its neighbours, so the counts add up to the library's own.

A space between two characters that are no white space always begins a pre-token, so what lies between
two such spaces is cut and counted by itself, once per worker: a word that came before costs one look-up.
The proof is done once, by the driver.
"""

from __future__ import annotations

import functools
import json
import os
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from ._support import column_of, small, texts_of

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
#: Entries that a worker remembers of what it had to merge; past that it starts afresh.
CACHE_ENTRIES = 1_000_000
#: The longest stretch between spaces that is remembered; and where a count of tokens is held beside that of whole ones.
LONGEST, WHOLE = 64, 1 << 48


def _byte_letters() -> dict[int, str]:
    """The printable stand-ins of byte-level vocabularies: printable bytes are themselves, others follow from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {b: chr(b) for b in plain} | {b: chr(256 + k) for k, b in enumerate(rest)}


class PreTokenCounter:
    """Counts tokens by pre-token; one per worker process and vocabulary."""

    #: Fixed value: the split pattern of byte-level BPE vocabularies of this family.
    PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

    def __init__(self, path: str, proven: frozenset[str] | None = None):
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            self.settings = json.load(f)
        pre = self.settings["pre_tokenizer"]
        if (pre["type"], pre["add_prefix_space"], pre["use_regex"], self.settings["normalizer"]) != ("ByteLevel", False, True, None):
            raise ValueError(f"{path}: not a plain byte-level vocabulary")
        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.find = regex.compile(self.PATTERN).findall
        special = [t["content"] for t in self.settings["added_tokens"]]
        self.special = regex.compile("|".join(map(regex.escape, sorted(special, key=len, reverse=True)))) if special else None
        self.proven = self.prove() if proven is None else proven
        self.known: dict[str, int] = dict.fromkeys(self.proven, 1)
        self.words: dict[str, int] = {}

    def prove(self) -> frozenset[str]:
        """The vocabulary strings that are one pre-token and that the library encodes alone as one token."""
        back = {c: b for b, c in _byte_letters().items()}
        strings = []
        for token in self.settings["model"]["vocab"]:
            try:
                text = bytes(back[c] for c in token).decode("utf-8")
            except (KeyError, UnicodeDecodeError):
                continue
            if self.find(text) == [text]:
                strings.append(text)
        encoded = self.tokenizer.encode_batch_fast(strings, add_special_tokens=False)
        return frozenset(s for s, e in zip(strings, encoded) if len(e.ids) == 1)

    def merge(self, strings: list[str]) -> None:
        """Let the library merge what the shortcut does not cover."""
        if len(self.known) > len(self.proven) + CACHE_ENTRIES:
            self.known = dict.fromkeys(self.proven, 1)
        for s, e in zip(strings, self.tokenizer.encode_batch_fast(strings, add_special_tokens=False)):
            self.known[s] = len(e.ids)

    def stretches(self, texts: list[str]) -> list[int]:
        """For each text without special tokens: its tokens, and WHOLE for each that the shortcut counted."""
        cuts = list(map(self.find, texts))
        if new := {s for cut in cuts for s in cut if s not in self.known}:
            self.merge(list(new))
        known, out = self.known, []
        for cut in cuts:
            counts = [known[s] if s in known else self.alone(s) for s in cut]
            out.append(sum(counts) + WHOLE * counts.count(1))
        return out

    def alone(self, string: str) -> int:
        """A pre-token that was forgotten when the cache was emptied."""
        self.known[string] = len(self.tokenizer.encode(string, add_special_tokens=False).ids)
        return self.known[string]

    @staticmethod
    def _open(part: str) -> bool:
        """Whether the space before or after a part may belong to a longer run of white space."""
        return not part or part[0].isspace() or part[-1].isspace()

    def piece(self, text: str) -> int:
        """``stretch`` of a whole piece, by its parts between spaces."""
        parts = text.split(" ")
        counts = list(map(self.words.get, parts[1:]))
        total, at = 0, 0
        if None in counts:
            if len(self.words) > CACHE_ENTRIES:
                self.words = {}
            new = list({p for p, n in zip(parts[1:], counts) if n is None and not self._open(p)})
            found = dict(zip(new, self.stretches([" " + p for p in new])))
            counts = [found.get(p) if n is None else n for p, n in zip(parts[1:], counts)]
            self.words.update((p, n) for p, n in found.items() if len(p) <= LONGEST)
        # The first part, and open ones with the closed part on either side, are cut together.
        counts.insert(0, None if self._open(parts[0]) else self.stretches([parts[0]])[0])
        while None in counts[at:]:
            first = last = counts.index(None, at)
            while last + 1 < len(counts) and counts[last + 1] is None:
                last += 1
            a, b = max(at, first - 1), min(len(parts) - 1, last + 1)
            while b + 1 < len(counts) and counts[b + 1] is None:  # the closed part between two open ones
                b += 1
                while b + 1 < len(counts) and counts[b + 1] is None:
                    b += 1
                b = min(len(parts) - 1, b + 1)
            total += sum(counts[at:a]) + self.stretches([(" " if a else "") + " ".join(parts[a : b + 1])])[0]
            at = b + 1
        return total + sum(counts[at:])

    def count(self, text: str) -> tuple[int, int]:
        """(tokens, those of them that the shortcut counted)."""
        pieces, special = [text], 0
        if self.special and self.special.search(text):
            special = len(self.special.findall(text))
            pieces = self.special.split(text)
        fast, total = divmod(sum(map(self.piece, pieces)), WHOLE)
        return total + special, fast


@functools.lru_cache(4)
def counter(path: str, proven: frozenset[str] | None = None) -> PreTokenCounter:
    return PreTokenCounter(path, proven)


def token_counts(df: DataFrame, path: str, limit: int = 512, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``df``: id, n_bytes, n_tokens, over_limit, n_whole (tokens that are a whole pre-token).

    A null text counts as the empty one (no bytes, no tokens); ids are passed through, null and repeated
    ones too; other columns are not read.  Special tokens that occur inside a text count as one token
    each, as the library does by default.  Repeated rows are counted each time, texts of any length whole; an
    empty table gives no rows.  Map-only: one scan, no shuffle.
    """
    proven = df.sparkSession.sparkContext.broadcast(counter(path).proven)  # at most the vocabulary

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(path, proven.value).count
        for batch in small(batches):
            texts = texts_of(batch, text_col)
            found = [count(t) for t in texts]
            yield pa.RecordBatch.from_arrays(
                [column_of(batch, id_col).cast(pa.int64()), pa.array([len(t.encode("utf-8")) for t in texts], pa.int64()), pa.array([n for n, _ in found], pa.int64()), pa.array([n > limit for n, _ in found]), pa.array([w for _, w in found], pa.int64())],
                names=[id_col, "n_bytes", "n_tokens", "over_limit", "n_whole"],
            )

    return df.select(id_col, text_col).mapInArrow(run, f"{id_col} long, n_bytes long, n_tokens long, over_limit boolean, n_whole long")
