"""Personal data: base patterns, and a semi-Markov conditional random field that adds spans.

The base finds e-mail addresses, IP addresses, cards and phone numbers by pattern. The field looks at
regions around digits and address signs: every candidate segment (of at most max_tokens tokens, with four to
nineteen digits or a written-out sign; a single token needs seven digits) is scored
by features of the whole span (its shape, its digits and separators, checksums, what stands before and
after), and dynamic programming over segments chooses boundaries and kinds together. It is trained on
sentences made from templates with a fixed seed: written-out addresses, numbers in national or grouped
form, plain numbers behind a word for telephone, and, as what must not be taken, dates, versions, amounts,
hexadecimal strings and other plain numbers. A region of any length is decoded from left to right: what is
kept of it is a score and a step back for each token, and no features.
Spans that overlap a base span are not added; base spans always stay.

Defined cases: a null or empty text has no span; offsets are code points, ends exclusive; repeated rows
give equal results; extra columns pass through unless they bear the name of an added one.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache
from itertools import accumulate

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame

from ..shipping import map_arrow
from .common import tick, without

KINDS = ("email", "ip", "card", "phone")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# a run of digits starts a match or none of its digits does, hence the look-behind and the possessive run
IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DIGIT = re.compile(r"[0-9]")
DIGITS = re.compile(r"[0-9]+")


# --- base patterns ---------------------------------------------------------------------------

def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        v = ord(c) - 48
        total += v if i % 2 == 0 else v * 2 - 9 * (v > 4)
    return total % 10 == 0


def emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost matches: the local part reaches back from each sign to the last match at most."""
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in LOCAL:
            start -= 1
        m = DOMAIN.match(text, at + 1) if start < at else None
        if m:
            yield start, m.end()
            done = m.end()
        at = text.find("@", max(at + 1, done))


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind's place in KINDS, end), sorted."""
    out = [(a, 0, b) for a, b in emails(text)] if "@" in text else []
    if DIGIT.search(text):
        if "." in text:
            out += [(m.start(), 1, m.end()) for m in IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p[-4:]) <= 255 for p in m.group().split("."))]
        for m in CARD.finditer(text):
            d = "".join(DIGITS.findall(m.group()))
            if 12 <= len(d) <= 19 and luhn(d):
                out.append((m.start(), 2, m.end()))
        if "+" in text:
            out += [(m.start(), 3, m.end()) for m in PHONE.finditer(text) if 9 <= sum(map(len, DIGITS.findall(m.group()))) <= 15]
    return sorted(out)


# --- the field -------------------------------------------------------------------------------

TOKEN = re.compile(r"[A-Za-z]+|[0-9]+|[^\sA-Za-z0-9]|\s+")
#: Words before a telephone number (fixed values).
CALLED = ("tel", "telephone", "phone", "call", "fax", "mobile", "cell")
#: Where a region may lie: digits in a shape that is not one plain number, a number behind a word for telephone, or a written-out sign.
TRIGGER = re.compile(rf"[0-9]+[\s.()/-]{{1,3}}[0-9(]|\([0-9]|[(\[]\s?(?:at|dot)\s?[)\]]|\sdot\s|@|\b(?:{'|'.join(CALLED)})\b[^0-9\n]{{0,12}}[0-9]{{7}}", re.ASCII | re.IGNORECASE)
LEAST_DIGITS, MOST_DIGITS, ALONE_DIGITS = 4, 19, 7


@dataclass(frozen=True)
class Settings:
    max_tokens: int = 32
    buckets: int = 1 << 13
    epochs: int = 8
    rate: float = 0.3
    sentences: int = 1200
    margin: int = 48
    seed: int = 3


def shape(s: str) -> str:
    """Digits by the length of their runs, letters as one sign, white space as one, all else as it is."""
    return re.sub(r"[^\W\d_]+", "a", re.sub(r"[0-9]+", lambda m: f"9{min(len(m.group()), 17)}", re.sub(r"\s+", "_", s)))


def features(text: str, start: int, end: int, buckets: int) -> np.ndarray:
    """Buckets of a span's features (for any kind; weights differ by kind)."""
    s = text[start:end]
    digits = "".join(DIGITS.findall(s))
    parts = [p for p in re.split(r"[^0-9]+", s) if p]
    before = re.search(r"([A-Za-z]+|[0-9]+|[^\s])\s*$", text[max(0, start - 24) : start])
    before = before.group(1) if before else "^"
    edge = (text[start - 1 : start] or "^"), (text[end : end + 1] or "$")
    joined = "".join("d" if c.isdigit() else "a" if c.isalpha() else "_" if c.isspace() else c for c in edge)
    low = s.lower()
    signs = ("@" in s or bool(re.search(r"[(\[\s]at[)\]\s]", low))) + 2 * bool(re.search(r"\.[a-z]|[(\[\s]dot[)\]\s]", low))
    names = [
        f"shape {shape(s)}", f"skeleton {re.sub('[0-9]+', '', shape(s))}", f"digits {min(len(digits), 20)}", f"parts {[len(p) for p in parts][:6]}", f"separators {sorted(set(re.sub('[A-Za-z0-9]', '', s)))[:4]}",
        f"signs {signs}", f"edges {joined}", f"before {'9' if before.isdigit() else before.lower()[:12]}", f"checksum {len(digits) in range(12, 20) and luhn(digits)} {len(parts) > 1}",
        f"octets {len(parts) == 4 and all(len(p) <= 3 and int(p) <= 255 for p in parts)} {signs}", f"letters {bool(re.search('[A-Za-z]', s))} {bool(digits)}", f"first {'9' if s[0].isdigit() else 'a' if s[0].isalpha() else s[0]} last {'9' if s[-1].isdigit() else 'a' if s[-1].isalpha() else s[-1]}",
    ]
    return np.array([xxhash.xxh3_64_intdigest(n.encode("utf-8", "surrogatepass")) % buckets for n in names], np.int64)


def segments(tokens: list[tuple[int, int]], text: str, s: Settings) -> list[list[int]]:
    """For each place between tokens, where candidate segments that end there begin: on something visible, with digits or a sign."""
    words = [text[a:b] for a, b in tokens]
    visible = [not w[0].isspace() for w in words]
    digits = [0, *accumulate(len(w) if "0" <= w[0] <= "9" else 0 for w in words)]
    signs = [0, *accumulate(int(w == "@" or w.lower() in ("at", "dot")) for w in words)]
    out: list[list[int]] = [[]]
    for j in range(1, len(tokens) + 1):
        begins = range(max(0, j - s.max_tokens), j) if visible[j - 1] else ()
        out.append([
            i for i in begins
            if visible[i] and (n := digits[j] - digits[i]) <= MOST_DIGITS and (n >= (LEAST_DIGITS if j - i > 1 else ALONE_DIGITS) or (j - i > 2 and signs[j - 1] > signs[i + 1]))
        ])
    return out


class Field:
    """Weights by bucket and kind; the outside label scores 0 on each token."""

    def __init__(self, weights: np.ndarray, s: Settings) -> None:
        self.weights, self.s = weights, s

    def lattice(self, text: str) -> tuple[list[tuple[int, int]], list[tuple[int, int]], list[np.ndarray]]:
        tokens = [m.span() for m in TOKEN.finditer(text)]
        spans = [(i, j) for j, begins in enumerate(segments(tokens, text, self.s)) for i in begins]
        return tokens, spans, [features(text, tokens[i][0], tokens[j - 1][1], self.s.buckets) for i, j in spans]

    def decode(self, text: str) -> list[tuple[int, int, int]]:
        """Best spans of a region as (start, kind, end)."""
        tokens = [m.span() for m in TOKEN.finditer(text)]
        best, back = [0.0] * (len(tokens) + 1), [None] * (len(tokens) + 1)
        for j, begins in enumerate(segments(tokens, text, self.s)):
            best[j] = best[j - 1] if j else 0.0
            for i in begins:
                scores = self.weights[features(text, tokens[i][0], tokens[j - 1][1], self.s.buckets)].sum(0)
                kind = int(scores.argmax())
                if best[i] + scores[kind] > best[j]:
                    best[j], back[j] = best[i] + float(scores[kind]), (i, kind)
        out, j = [], len(tokens)
        while j:
            if back[j]:
                i, kind = back[j]
                out.append((tokens[i][0], kind, tokens[j - 1][1]))
                j = i
            else:
                j -= 1
        return out[::-1]

    def learn(self, lattice: tuple, gold: list[tuple[int, int, int]], rate: float) -> None:
        """One gradient step of the log-likelihood, by forward and backward sums over segmentations."""
        tokens, spans, found = lattice
        n = len(tokens)
        scores = np.array([self.weights[f].sum(0) for f in found]) if spans else np.zeros((0, len(KINDS)))
        ahead, behind = np.full(n + 1, -np.inf), np.full(n + 1, -np.inf)
        ahead[0] = behind[n] = 0
        total = np.logaddexp.reduce(scores, axis=1) if len(spans) else np.zeros(0)
        ends: dict[int, list[int]] = {}
        starts: dict[int, list[int]] = {}
        for k, (i, j) in enumerate(spans):
            ends.setdefault(j, []).append(k)
            starts.setdefault(i, []).append(k)
        for j in range(1, n + 1):
            ahead[j] = np.logaddexp.reduce([ahead[j - 1], *(ahead[spans[k][0]] + total[k] for k in ends.get(j, ()))])
        for i in range(n - 1, -1, -1):
            behind[i] = np.logaddexp.reduce([behind[i + 1], *(behind[spans[k][1]] + total[k] for k in starts.get(i, ()))])
        wanted = {(a, b): kind for a, kind, b in gold}
        for k, (i, j) in enumerate(spans):
            p = np.exp(np.minimum(0, ahead[i] + scores[k] + behind[j] - ahead[n]))
            kind = wanted.get((tokens[i][0], tokens[j - 1][1]))
            step = -p
            if kind is not None:
                step[kind] += 1
            if np.abs(step).max() > 1e-4:
                np.add.at(self.weights, found[k], rate * step)


def sentence(rng: np.random.Generator) -> tuple[str, list[tuple[int, int, int]]]:
    """A made sentence with its gold spans."""
    def word() -> str:
        return "".join(rng.choice(list("abcdefghilmnoprstu"), int(rng.integers(1, 9))))

    def number(n: int) -> str:
        return "".join(map(str, rng.integers(0, 10, n)))

    def checked(n: int) -> str:
        d = number(n - 1)
        return next(d + str(c) for c in range(10) if luhn(d + str(c)))

    def pick(*options):
        return options[int(rng.integers(len(options)))]

    octets = [str(x) for x in rng.integers(0, pick(20, 256), 4)]
    card = checked(16)
    groups = [card[i : i + 4] for i in range(0, 16, 4)]
    name = pick(word(), f"{word()}.{word()}", f"{word()}{number(2)}")
    hosts = pick("", f"{word()}.") + f"{word()}.{pick('com', 'org', 'net', 'example.com', 'de', 'fr')}"
    spoken = hosts.replace(".", pick(" dot ", " (dot) ", " [dot] "))
    hit = pick(
        (0, f"{word()}.{number(2)}@{word()}{number(1)}.example.com"), (0, f"{word()}@{hosts}"), (0, f"{name}{pick(' (at) ', ' [at] ', ' at ')}{spoken}"), (0, f"{name}{pick(' (at) ', ' [at] ', ' at ')}{spoken}"), (0, f"{name} [at] {hosts}"),
        (1, ".".join(octets)), (1, pick(" . ", "[.]", "(.)").join(octets)), (2, card), (2, pick(" ", "-", ".", " - ").join(groups)),
        (3, number(int(rng.integers(9, 12)))), (3, pick(" ", ".", "-").join(number(2) for _ in range(5))), (3, f"{number(4)} {number(3)} {number(4)}"),
        (3, f"+{number(1)} ({number(3)}) {number(3)}-{number(4)}"), (3, f"({number(3)}) {number(3)}-{number(4)}"), (3, f"{number(3)}-{number(3)}-{number(4)}"), (3, f"00{number(2)} {number(3)} {number(7)}"), (3, f"{number(3)}.{number(3)}.{number(4)}"),
    )
    miss = pick(
        number(int(rng.integers(1, 13))), number(16), f"{number(4)} {number(4)} {number(4)}", f"{number(1)}.{number(1)}", f"{number(1)}.{number(1)}.{number(1)}", f"20{number(2)}-{pick('01', '07', '11')}-{number(2)}", f"{number(2)}/{number(2)}/20{number(2)}", f"{number(3)},{number(3)}.{number(2)}",
        "".join(rng.choice(list("0123456789abcdef"), 40)), f"{number(1)}-{number(1)}", f"({number(4)})", f"{number(2)}:{number(2)}", f"{number(4)} {number(5)}", f"{word()} at {word()}", f"polka dot {word()}", f"{word()} at {word()} and {number(2)} dot {word()}", f"v{number(1)}.{number(2)}.{number(1)}.{number(4)}", f"{number(3)} - {number(3)}", f"1{number(2)}.9{number(2)}.{number(3)}.{number(1)}",
    )
    called = pick(*CALLED) + pick(" ", ": ", " me on ", ". ")
    lead = called if hit[0] == 3 and (hit[1].isdigit() or rng.random() < 0.5) else pick("", "card ", "from ", "ip ", "mail ", "of the ", "on ")
    other = pick("", "", "order ", "id ", "isbn ", "no. ", "in ", "about ")
    out, gold = " ".join(word() for _ in range(int(rng.integers(0, 4)))) + " ", []
    for kind, s in ((None, miss), hit)[:: pick(1, -1)] if rng.random() < 0.7 else ((None, miss),):
        out += lead if kind is not None else other
        if kind is not None:
            gold.append((len(out), kind, len(out) + len(s)))
        out += s + pick(" ", ", ", ". ", "!! ", " | ") + word() + " "
    return out, gold


@lru_cache(maxsize=2)
def trained(s: Settings = Settings()) -> np.ndarray:  # noqa: B008
    """The weights (buckets by kinds), from made sentences; the same for every call with equal settings."""
    rng = np.random.default_rng(s.seed)
    field = Field(np.zeros((s.buckets, len(KINDS))), s)
    made = [(field.lattice(text), gold) for text, gold in (sentence(rng) for _ in range(s.sentences))]
    for epoch in range(s.epochs):
        for i in rng.permutation(len(made)):
            field.learn(*made[i], s.rate / (1 + epoch))
    return field.weights


def regions(text: str, margin: int) -> Iterator[tuple[int, int]]:
    """Stretches around triggers, widened to white space, joined where they meet."""
    begin = end = -1
    for m in TRIGGER.finditer(text):
        a, b = max(0, m.start() - margin), min(len(text), m.end() + margin)
        if a <= end:
            end = b
            continue
        if end >= 0:
            yield begin, end
        begin, end = a, b
    if end >= 0:
        yield begin, end


def added_spans(text: str, base: list[tuple[int, int, int]], field: Field) -> list[tuple[int, int, int]]:
    """Spans that the field finds outside base spans; base spans part the regions, so no segment crosses one."""
    out = []
    for a, b in regions(text, field.s.margin):
        while a > 0 and not text[a - 1].isspace() and b - a < 4 * field.s.margin:
            a -= 1
        cuts = [(x, y) for x, _, y in base if x < b and y > a]
        at = a
        for x, y in [*sorted(cuts), (b, b)]:
            if x > at and TRIGGER.search(text, at, x):
                out += [(at + p, kind, at + q) for p, kind, q in field.decode(text[at:x])]
            at = max(at, y)
    taken = sorted((x, y) for x, _, y in base)
    return [s for s in out if not any(x < s[2] and y > s[0] for x, y in taken)]


def personal_data(docs: DataFrame, s: Settings = Settings(), text_col: str = "text") -> DataFrame:  # noqa: B008
    """docs with n_email, n_ip, n_card, n_phone (base), base (text form), spans (all, text form)."""
    added = (*(f"n_{k}" for k in KINDS), "base", "spans")
    own = without(docs.columns, *added)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema if f.name in own) + ", " + ", ".join(f"n_{k} long" for k in KINDS) + ", base string, spans string"
    sent = docs.sparkSession.sparkContext.broadcast(trained(s))  # buckets by kinds: fixed size
    form = lambda spans: ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        field = Field(sent.value, s)
        for batch in batches:
            rows = []
            for text in batch.column(batch.schema.get_field_index(text_col)).to_pylist():
                base = base_spans(text) if text else []
                more = added_spans(text, base, field) if text else []
                rows.append((*(sum(k == i for _, k, _ in base) for i in range(len(KINDS))), form(base), form(sorted({*base, *more}))))
            columns = list(zip(*rows, strict=True)) or [()] * len(added)
            kinds = [pa.int64()] * len(KINDS) + [pa.string()] * 2
            yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=[*batch.schema.names, *added])

    return map_arrow(docs.select(*map(tick, own)), run, schema)
