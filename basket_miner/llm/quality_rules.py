"""Quality rules, line first: each line is judged, failing lines go, and a document that loses too much goes.

A line fails by punctuation (too many words with symbols, or shouted), as navigation (one or two words
that end without a stop), as boilerplate (a known phrase), by repetition (few distinct words, or equal
to an earlier line of its document). The document is rejected if failing lines hold more than
max_lost_percent of its words, or by the base rule (too short, or mostly repeated three-word windows).

Defined cases: a null or empty text has no words and fails the base rule; lines without a word are
neither judged nor removed; extra columns pass through unless they bear the name of an added one.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..shipping import map_arrow
from .common import column_bytes, tick, windows, without, word_hashes

#: Phrases of boilerplate lines (fixed values), in lower case.
BOILERPLATE = ("all rights reserved", "licensed under", "terms of use", "terms of service", "privacy policy", "copyright", "cookie", "subscribe", "click here", "javascript", "sign in", "sign up")
SYMBOLS, SPACE = b"#*$%&|<>", b" \t\n\x0b\x0c\r"
UPPER = bytes(range(65, 91))
STOPS = (b".", b"!", b"?", b":", b";", b'"', b"'", b")")
_PHRASE = re.compile("|".join(BOILERPLATE).encode())
_SYMBOL_WORD = re.compile(rb"[^ \t-\r]*[#*$%&|<>][^ \t-\r]*")


@dataclass(frozen=True)
class LineRules:
    min_words: int = 50
    max_repeat_percent: int = 50
    max_symbol_percent: int = 20
    max_caps_percent: int = 50
    distinct_of: int = 3
    long_line: int = 6
    max_lost_percent: int = 30


def _without(b: bytes, chars: bytes) -> int:
    return len(b) - len(b.translate(None, chars))


def line_fails(line: bytes, words: list[bytes], rules: LineRules) -> bool:
    """Whether a line with at least one word fails by itself."""
    n = len(words)
    if _without(line, SYMBOLS) and 100 * len(_SYMBOL_WORD.findall(line)) > rules.max_symbol_percent * n:
        return True
    if 100 * _without(line, UPPER) > rules.max_caps_percent * n and 100 * sum(w.lower() != w and w.upper() == w for w in words) > rules.max_caps_percent * n:
        return True
    if n <= 2 and not words[-1].endswith(STOPS):
        return True
    if n >= rules.long_line and rules.distinct_of * len(set(words)) < n:
        return True
    return bool(_PHRASE.search(line.lower()))


def repeat_words(words: list[bytes], k: int = 3) -> int:
    """Words inside k-word windows that the text holds twice or more."""
    w = windows(word_hashes(words), k)
    if len(w) < 2:
        return 0
    order = np.argsort(w)
    same = w[order[1:]] == w[order[:-1]]
    if not same.any():
        return 0
    twice = np.zeros(len(w), bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    covered = np.zeros(len(words) + 1, np.int32)
    at = np.flatnonzero(twice)
    np.add.at(covered, at, 1)
    np.add.at(covered, at + k, -1)
    return int((np.cumsum(covered) > 0).sum())


def judge(text: bytes, rules: LineRules) -> tuple[int, int, int, int, int, int, bool, bool, bytes]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_lost_words, base_failed, kept, cleaned text."""
    words: list[bytes] = []
    seen: set[bytes] = set()
    dup = lost = 0
    good: list[bytes] = []
    for line in text.split(b"\n"):
        own = line.split()
        if own:
            words += own
            again = line in seen
            seen.add(line)
            dup += again
            if again or line_fails(line, own, rules):
                lost += len(own)
                continue
        good.append(line)
    n = len(words)
    points = len(text.decode("utf-8", "surrogatepass")) - _without(text, SPACE)
    repeated = repeat_words(words)
    failed = n < rules.min_words or 100 * repeated > rules.max_repeat_percent * n
    return n, points, _without(text, SYMBOLS), dup, repeated, lost, failed, not failed and 100 * lost <= rules.max_lost_percent * n, b"\n".join(good)


ADDED = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lost_words", "base_failed", "kept", "cleaned_text")


def quality_rules(docs: DataFrame, rules: LineRules = LineRules(), text_col: str = "text") -> DataFrame:  # noqa: B008
    """docs with the counts, base_failed, kept and cleaned_text (the text without its failing lines)."""
    own = without(docs.columns, *ADDED)
    passed = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema if f.name in own)
    schema = f"{passed}, " + ", ".join(f"{c} long" for c in ADDED[:6]) + ", base_failed boolean, kept boolean, cleaned_text string"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = list(zip(*(judge(t or b"", rules) for t in column_bytes(batch, text_col)), strict=True)) or [()] * len(ADDED)
            kinds = [pa.int64()] * 6 + [pa.bool_()] * 2
            more = [pa.array(found[i], kinds[i]) for i in range(8)] + [pa.array(found[8], pa.binary()).cast(pa.string())]
            yield pa.RecordBatch.from_arrays([*batch.columns, *more], names=[*batch.schema.names, *ADDED])

    return map_arrow(docs.select(*map(tick, own)), run, schema)
