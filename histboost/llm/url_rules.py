"""URL filters: wildcard rules run side by side as one bit-parallel automaton.

Every rule is a glob over the canonical URL (``.`` + lower-cased host + path).  All globs are packed
into one row of 64-bit words: each literal is a bit, a wildcard is a self-loop of the bit before it.
One Shift-And step - shift, mask by the character, keep the loops - moves every rule at once; whole
columns of URLs are stepped together.  URLs beyond ``LONG`` bytes take the same step on Python's
integers, which are multiword themselves.

Glob syntax: ``*`` any run without ``/``, ``**`` any run, ``?`` one character other than ``/``,
backslash takes the next character literally.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ._support import column_of

#: Bytes from which a URL is stepped alone, and cells of a batch that is stepped together.
LONG, CELLS = 2048, 8_000_000
_ASCII_LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
_TOKEN = re.compile(r"(\*\*)|(\*)|(\?)|\\(.)|(.)", re.S)


@dataclass(frozen=True)
class Rule:
    """``block`` or ``allow`` for a host, all its subdomains, and the paths that begin with ``path``."""

    verdict: str
    host: str
    path: str

    @property
    def name(self) -> str:
        return self.host + self.path

    @property
    def glob(self) -> str:
        plain = lambda s: re.sub(r"([*?\\])", r"\\\1", s)
        return f"*.{plain(self.host)}{plain(self.path)}**"


#: The rules of the production list, and the globs that judge what no rule fits (blocked if one matches).
RULES = (
    Rule("block", "com", "/en/"),
    Rule("allow", "example.com", "/en/7"),
    Rule("allow", "net", "/de/"),
    Rule("block", "example.net", "/de/8"),
    Rule("block", "org", "/es/"),
)
BLOCKED_GLOBS = ("*casino*", "*casino*/**", "*cheap-pills*", "*cheap-pills*/**", "*free-bets*", "*free-bets*/**", "**/wp-login*")


def canonical(url: str | None) -> tuple[str, str]:
    """(host, path): see ``url_verdicts``; both empty for null or without ``://``."""
    _, mark, rest = (url or "").partition("://")
    if not mark:
        return "", ""
    host = re.split(r"[/?#]", rest, maxsplit=1)[0]
    return host.translate(_ASCII_LOWER), re.split(r"[?#]", rest[len(host) :], maxsplit=1)[0]


class GlobAutomaton:
    """All globs in one Shift-And automaton; ``match`` tells for each text which globs accept it whole."""

    def __init__(self, globs: list[str]):
        accept, loop_any, loop_part, loop_one, start, enter, at = 0, 0, 0, 0, 0, [0] * 256, 0
        self.finals = []
        for glob in globs:
            bit = 1 << at
            start |= bit
            for any_run, part_run, one, literal, char in _TOKEN.findall(glob):
                if any_run:
                    loop_any |= bit
                elif part_run:
                    loop_part |= bit
                else:
                    for byte in (literal or char).encode("utf-8") if not one else b"?":
                        at += 1
                        bit = 1 << at
                        # A character's first byte enters, the bytes that continue it stay.
                        for c in [c for c in range(256) if c != 47 and not 128 <= c < 192] if one else [byte]:
                            enter[c] |= bit
                        loop_one |= bit if one else 0
            accept |= bit
            self.finals.append(at)
            at += 1
        self.words = max(1, -(-at // 64))
        self.start, self.enter = start, enter
        self.stay = [loop_any | (0 if c == 47 else loop_part) | (loop_one if 128 <= c < 192 else 0) for c in range(256)]
        self.enter_words = np.array([self._split(x) for x in self.enter])
        self.stay_words = np.array([self._split(x) for x in self.stay])

    def _split(self, x: int) -> list[np.uint64]:
        return [np.uint64(x >> 64 * w & 0xFFFF_FFFF_FFFF_FFFF) for w in range(self.words)]

    def _one(self, text: bytes) -> int:
        state, enter, stay = self.start, self.enter, self.stay
        for c in text:
            state = (state << 1) & enter[c] | state & stay[c]
            if not state:
                break
        return state

    def _together(self, texts: list[bytes]) -> np.ndarray:
        size = np.array([len(t) for t in texts])
        chars = np.zeros((len(texts), max(1, size.max())), np.uint8)
        for k, t in enumerate(texts):
            chars[k, : len(t)] = np.frombuffer(t, np.uint8)
        state = np.tile(np.array(self._split(self.start)), (len(texts), 1))
        for at in range(size.max()):
            live = np.nonzero(size > at)[0]
            now, c = state[live], chars[live, at]
            moved = now << np.uint64(1)
            moved[:, 1:] |= now[:, :-1] >> np.uint64(63)
            state[live] = moved & self.enter_words[c] | now & self.stay_words[c]
        return state

    def match(self, texts: list[bytes]) -> np.ndarray:
        """Booleans, texts x globs."""
        out = np.zeros((len(texts), len(self.finals)), bool)
        short = sorted((k for k, t in enumerate(texts) if len(t) < LONG), key=lambda k: len(texts[k]))
        word, bit = np.divmod(np.array(self.finals, np.int64), 64)
        while short:
            n = len(short)
            while n > 1 and n * len(texts[short[n - 1]]) > CELLS:
                n //= 2
            part, short = short[:n], short[n:]
            state = self._together([texts[k] for k in part])
            out[part] = (state[:, word] >> bit.astype(np.uint64)[None, :]) & np.uint64(1) > 0
        for k, t in enumerate(texts):
            if len(t) >= LONG:
                state = self._one(t)
                out[k] = [state >> f & 1 for f in self.finals]
        return out


def url_verdicts(
    df: DataFrame, rules: tuple[Rule, ...] = RULES, blocked_globs: tuple[str, ...] = BLOCKED_GLOBS, id_col: str = "page_id", url_col: str = "url"
) -> DataFrame:
    """One row per row of ``df``: id, host, path, rule, verdict.

    Host: after the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased; path: from there up
    to ``?``, ``#`` or the end; both empty for a null URL or one without ``://``.  Of the rules that fit, the
    longest wins (of equally long ones the first listed); where none fits, ``rule`` is null and the globs
    decide: block if one accepts the canonical URL, else allow.  Map-only; ids pass through as they are.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = GlobAutomaton([r.glob for r in rules] + list(blocked_globs))
        order = sorted(range(len(rules)), key=lambda k: -len(rules[k].name))
        for batch in batches:
            parts = [canonical(u) for u in column_of(batch, url_col).to_pylist()]
            hit = machine.match([f".{h}{p}".encode("utf-8", "surrogatepass") for h, p in parts])
            best = [next((k for k in order if row[k]), None) for row in hit]
            dark = hit[:, len(rules) :].any(axis=1)
            yield pa.RecordBatch.from_arrays(
                [column_of(batch, id_col).cast(pa.int64()), pa.array([h for h, _ in parts], pa.string()), pa.array([p for _, p in parts], pa.string()),
                 pa.array([None if k is None else rules[k].name for k in best], pa.string()), pa.array([rules[k].verdict if k is not None else "block" if d else "allow" for k, d in zip(best, dark)], pa.string())],
                names=[id_col, "host", "path", "rule", "verdict"],
            )

    return df.select(id_col, url_col).mapInArrow(run, f"{id_col} long, host string, path string, rule string, verdict string")
