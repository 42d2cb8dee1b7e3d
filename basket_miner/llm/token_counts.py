"""Token counts with a whole-token shortcut.

Offline, every vocabulary string that ends a word is proved or refuted: it counts as one token if the
splitter leaves it whole and the tokenizer gives one id. A pre-token of that set is one token; only
the rest is merged by the tokenizer's model, once per distinct run of characters while memory has room.

Defined cases: a null or empty text has no bytes and no tokens; special strings in a text are one token
each, as the library has it; a tokenizer file of another kind (model, splitter or normaliser) is refused with a
ValueError; extra columns pass through unless they bear the name of an added one.
"""

from __future__ import annotations

import json
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from ..shipping import map_arrow
from .common import column_bytes, tick, without

#: What the splitter of the word vocabulary keeps (fixed value, from the tokenizer's file).
WORD_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: What a tokenizer file must say (fixed values): model, end of a word, splitter, normalisers.
KIND = ("BPE", "</w>", WORD_PATTERN, ("NFC", "Replace", "Lowercase"))
REMEMBERED = 600_000
#: Letters whose lower case is newer than this Python's tables (fixed values).
NEW_LOWER = {0x3A3: 0x3C3, 0xA7CB: 0x264, 0xA7DA: 0xA7DB, 0xA7DC: 0x19B}
_LOADED: dict[str, "WholeTokenCounter"] = {}


class WholeTokenCounter(dict):
    """Counts tokens; as a dict it maps a run of bytes between ASCII white space to its number of tokens.

    White space ends a pre-token and composes with nothing, so each run can be counted by itself.
    """

    def __init__(self, file: str) -> None:
        from tokenizers import Tokenizer

        super().__init__()
        self.tokenizer = Tokenizer.from_file(file)
        self.model = self.tokenizer.model
        spec = json.load(open(file, encoding="utf-8"))
        if kind_of(spec) != KIND:
            raise ValueError(f"{file} is no lower-casing word tokenizer with end-of-word merges: {kind_of(spec)}")
        self.split = regex.compile(WORD_PATTERN).findall
        self.specials = regex.compile("|".join(regex.escape(t["content"]) for t in spec["added_tokens"]))
        self.symbols = {b: c for c, b in bytes_of_symbols().items()}
        self.whole = self.prove(spec["model"]["vocab"], spec["model"]["end_of_word_suffix"])

    def prove(self, vocabulary: dict[str, int], end: str) -> frozenset[str]:
        """The strings that alone are one token, each shown by the tokenizer itself."""
        shown, strings = bytes_of_symbols(), []
        for v in vocabulary:
            if v.endswith(end):
                try:
                    strings.append(bytes(shown[c] for c in v[: -len(end)]).decode())
                except (KeyError, UnicodeDecodeError):
                    continue
        left = [s for s in strings if self.split(s) == [s] and self.normal(s) == s]
        return frozenset(s for s, e in zip(left, self.tokenizer.encode_batch(left, add_special_tokens=False), strict=True) if len(e.ids) == 1)

    @staticmethod
    def normal(text: str) -> str:
        """Composed and lower case; the library lowers each character by itself, so a sigma is never final."""
        if not text.isascii():
            text = unicodedata.normalize("NFC", text).translate(NEW_LOWER)
        return text.lower()

    def part(self, p: str) -> int:
        """Tokens of a pre-token: one if it is proved whole, else as many as the merges leave."""
        if p in self.whole:
            return 1
        plain = p.isascii() and p.isprintable()  # such characters stand for themselves
        return len(self.model.tokenize(p if plain else "".join([self.symbols[b] for b in p.encode("utf-8", "surrogatepass")])))

    def __missing__(self, run: bytes) -> int:
        text = run.decode("utf-8", "surrogatepass")
        pieces = self.specials.split(text) if "<|" in text else [text]
        n = len(pieces) - 1 + sum(self.part(p) for piece in pieces for p in self.split(self.normal(piece)))
        if len(run) <= 64:
            if len(self) >= REMEMBERED:
                self.clear()
            self[run] = n
        return n

    def counts(self, texts: list[bytes | None]) -> list[int]:
        return [sum(map(self.__getitem__, t.split())) if t else 0 for t in texts]


def kind_of(spec: dict) -> tuple:
    """Model, end of a word, splitter and normalisers of a tokenizer file."""
    steps = lambda part, key: (spec.get(part) or {}).get(key) or []
    split = next((x["pattern"]["Regex"] for x in steps("pre_tokenizer", "pretokenizers") if x["type"] == "Split" and "Regex" in x["pattern"]), None)
    return spec["model"]["type"], spec["model"].get("end_of_word_suffix"), split, tuple(x["type"] for x in steps("normalizer", "normalizers"))


def bytes_of_symbols() -> dict[str, int]:
    """The byte that each printable symbol of a byte-level vocabulary stands for."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def counter(file: str) -> WholeTokenCounter:
    """The counter of a file, made once in a worker."""
    if file not in _LOADED:
        _LOADED[file] = WholeTokenCounter(file)
    return _LOADED[file]


def tokenizer_file(name: str) -> str:
    from basket_miner import _tokenizer_assets

    return _tokenizer_assets.path(name)


def token_counts(docs: DataFrame, tokenizer: str = "word_bpe_49k.json", limit: int = 2048, text_col: str = "text") -> DataFrame:
    """docs with n_bytes, n_tokens and over_limit. tokenizer: a name that each executor looks up."""
    added = ("n_bytes", "n_tokens", "over_limit")
    own = without(docs.columns, *added)
    passed = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema if f.name in own)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(tokenizer_file(tokenizer)).counts
        for batch in batches:
            texts = column_bytes(batch, text_col)
            n = np.array(count(texts), np.int64)
            sizes = pa.array([len(t or b"") for t in texts], pa.int64())
            yield pa.RecordBatch.from_arrays([*batch.columns, sizes, pa.array(n), pa.array(n > limit)], names=[*batch.schema.names, *added])

    return map_arrow(docs.select(*map(tick, own)), run, f"{passed}, n_bytes long, n_tokens long, over_limit boolean")
