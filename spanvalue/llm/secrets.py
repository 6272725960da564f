"""Secret scans: fixed patterns, plus automata inferred from labelled credentials.

Labelled tokens (credentials and ordinary long tokens) are written over character classes
and put into prefix trees. States whose counts agree within Hoeffding bounds are merged
until a small probabilistic automaton is left for either label. Every candidate of every
text - each maximal run of credential characters of 16 or more - is scored by the
difference of the two log likelihoods a character, whatever characters it holds; formats
above a threshold are spans. Shorter runs are the business of the assignment pattern.

The automata are trained on the driver from a bounded table and sent with the code; the
corpus is scanned whole, in one narrow pass of Arrow batches, in time linear in each text.
A null text is an empty one and has no spans; repeated rows are scanned alike; extra columns
are ignored, whatever their names; ids may be of any type; an empty table gives an empty
result.
"""

from __future__ import annotations

import hashlib
import math
import random
import re
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Covered

# The base patterns, in the order that breaks ties.
KINDS = ("assign", "access", "hex", "format")
_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{32,}")
_CANDIDATE = re.compile(r"[A-Za-z0-9+/_.=-]{16,}")
_KEYWORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")

_VOWELS, _HEX_CONSONANTS = "aeiouy", "bcdf"
_CLASS = {c: "V" if c.lower() in _VOWELS else "C" for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZ"}
_CLASS |= {c: ("e" if c in "ae" else "v") if c in _VOWELS else "b" if c in _HEX_CONSONANTS else "k" for c in "abcdefghijklmnopqrstuvwxyz"}
_CLASS |= dict.fromkeys("0123456789", "0")
_TABLE = str.maketrans(_CLASS)


def symbols(token: str) -> str:
    """The token over character classes: vowels and consonants in either case (those of hexadecimals apart), digits; marks stand for themselves."""
    return token.translate(_TABLE)


def labelled_tokens(count: int = 1200, seed: int = 7) -> list[tuple[str, int]]:
    """The built-in labelled table: made-up credentials (1) and ordinary long tokens (0), from a seed."""
    r = random.Random(seed)
    upper, lower, digits = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz", "0123456789"
    draw = lambda alphabet, n: "".join(r.choices(alphabet, k=n))
    mixed = upper + lower + digits
    secret = (
        lambda: draw(upper, 4) + draw(upper + digits, 16), lambda: draw("abcdef" + digits, r.choice((40, 64))), lambda: draw("ABCDEF" + digits, r.choice((32, 40, 64))),
        lambda: draw(mixed + "+/", 40), lambda: draw(lower, 3) + "_" + draw(mixed, 36), lambda: draw(lower, 2) + "_live_" + draw(mixed, 24),
        lambda: ".".join(draw(mixed + "_-", n) for n in (36, 60, 43)), lambda: draw(mixed, r.randint(20, 44)), lambda: draw(mixed, r.randint(20, 44)), lambda: draw(lower + digits, r.randint(24, 40)), lambda: draw(mixed + "_-", r.randint(24, 64)), lambda: draw(mixed + "+/", r.choice((42, 62))) + "=" * r.randint(0, 2),
        lambda: draw(upper + lower, r.randint(24, 40)), lambda: draw(upper + digits, r.randint(24, 40)), lambda: draw(lower, r.randint(24, 40)),
    )
    syllables = "the ing er ion ver sch lich keit tion ment eau que elle ent amente os ar re an on en st ha chts zung str ing ght ness pre".split()
    word = lambda k: "".join(r.choices(syllables, k=k))
    hexes = lambda n: draw("abcdef" + digits, n)
    uuid = lambda: "-".join(hexes(n) for n in (8, 4, 4, 4, 12))
    plain = (
        lambda: word(r.randint(5, 10)), lambda: word(r.randint(5, 12)), lambda: word(r.randint(5, 9)).capitalize(), lambda: word(r.randint(6, 9)).upper(), lambda: word(4) + "-" + word(4), lambda: word(3) + "_" + word(3) + "_" + word(3), lambda: "_".join(word(r.randint(1, 3)) for _ in range(r.randint(3, 4))).upper(), lambda: "_".join(word(2) for _ in range(3)).upper(),
        lambda: "/".join(word(2) for _ in range(4)) + ".html", lambda: "www." + word(4) + ".example.com", lambda: word(2) + draw(digits, 1) + ".example.com" + "." + word(2), lambda: word(3) + "." + draw(digits, 2),
        lambda: draw(digits, r.randint(16, 24)), lambda: f"{r.randint(1990, 2030)}-{r.randint(10, 12)}-{r.randint(10, 28)}" + "." + draw(digits, 6), lambda: f"20{draw(digits, 2)}-{draw(digits, 2)}-{draw(digits, 2)}T{draw(digits, 6)}.{draw(digits, 3)}Z",
        lambda: "=" * r.randint(16, 60), lambda: "-" * r.randint(16, 60), lambda: "." * r.randint(16, 40), lambda: "_" * r.randint(16, 40),
        lambda: word(4) + "." + word(4).capitalize(), lambda: word(1).capitalize() + word(2).capitalize() + word(3).capitalize() + word(2).capitalize(), lambda: word(1) + word(2).capitalize() + word(2).capitalize() + draw(digits, r.randint(0, 2)),
        uuid, uuid, lambda: uuid().upper(), lambda: r.choice(("ISBN-978-", "978-")) + "-".join(draw(digits, n) for n in (1, 3, 5, 1)), lambda: "sha256-" + word(3) + draw(digits, 1), lambda: "v" + ".".join(draw(digits, 1) for _ in range(3)) + "-" + draw(digits, 2) + "-g" + hexes(7),
        lambda: ".".join(draw(digits, r.randint(1, 3)) for _ in range(6)), lambda: word(2) + "-" + draw(digits, 1) + "." + draw(digits, 2) + "." + draw(digits, 1) + "-" + word(2) + ".tar.gz", lambda: "-".join(draw(digits, 4) for _ in range(4)), lambda: "10." + draw(digits, 4) + "/" + word(2) + "." + draw(digits, 4) + "." + draw(digits, 3),
        lambda: "/usr/" + word(1) + "/" + word(2) + "/" + word(2) + ".py", lambda: draw(upper, 2) + "-" + draw(digits, 4) + "-" + draw(digits, 4) + "-" + draw(digits, 2),
    )
    return [(make(), 1) for _ in range(count // len(secret)) for make in secret] + [(make(), 0) for _ in range(count // len(plain)) for make in plain]


@dataclass
class _State:
    visits: int = 0
    ends: int = 0
    count: dict[str, int] = field(default_factory=dict)
    to: dict[str, int] = field(default_factory=dict)


class Automaton:
    """A deterministic probabilistic automaton, inferred by merging compatible states of a prefix tree."""

    def __init__(self, tokens: Iterable[str], alpha: float = 0.05, alphabet: int = 68):
        self.states, self.alphabet = [_State()], alphabet
        for token in tokens:
            at = 0
            self.states[0].visits += 1
            for c in symbols(token):
                s = self.states[at]
                s.count[c] = s.count.get(c, 0) + 1
                if c not in s.to:
                    s.to[c] = len(self.states)
                    self.states.append(_State())
                at = s.to[c]
                self.states[at].visits += 1
            self.states[at].ends += 1
        self._slack = math.sqrt(0.5 * math.log(2 / alpha))
        self._merge_all()
        self._weights: list[dict[str, tuple[float, int]]] = []
        for s in self.states:
            total = s.visits + 0.5 * (alphabet + 1)
            self._weights.append({c: (math.log((n + 0.5) / total), s.to[c]) for c, n in s.count.items()} | {"": (math.log((s.ends + 0.5) / total), -1), "?": (math.log(0.5 / total), 0)})

    def _differ(self, n1: int, v1: int, n2: int, v2: int) -> bool:
        return bool(v1 and v2) and abs(n1 / v1 - n2 / v2) > self._slack * (1 / math.sqrt(v1) + 1 / math.sqrt(v2))

    def _compatible(self, a: int, b: int) -> bool:
        pairs = [(a, b)]
        while pairs:
            x, y = (self.states[i] for i in pairs.pop())
            if self._differ(x.ends, x.visits, y.ends, y.visits) or any(self._differ(x.count.get(c, 0), x.visits, y.count.get(c, 0), y.visits) for c in {*x.count, *y.count}):
                return False
            pairs += [(x.to[c], y.to[c]) for c in x.to if c in y.to and x.to[c] != y.to[c]]
        return True

    def _fold(self, a: int, b: int) -> None:
        """Add the tree below ``b`` into state ``a``."""
        pairs = [(a, b)]
        while pairs:
            i, j = pairs.pop()
            x, y = self.states[i], self.states[j]
            x.visits, x.ends = x.visits + y.visits, x.ends + y.ends
            for c, n in y.count.items():
                x.count[c] = x.count.get(c, 0) + n
                if c in x.to:
                    pairs.append((x.to[c], y.to[c]))
                else:
                    x.to[c] = y.to[c]

    def _merge_all(self) -> None:
        kept, fringe = [0], sorted(self.states[0].to.items())
        fringe = [(0, c) for c, _ in fringe]
        while fringe:
            parent, c = fringe.pop(0)
            child = self.states[parent].to[c]
            if child in kept:
                continue
            home = next((k for k in kept if self._compatible(k, child)), None)
            if home is None:
                kept.append(child)
            else:
                self.states[parent].to[c] = home
                self._fold(home, child)
            fringe = [(k, c) for k in kept for c in sorted(self.states[k].to) if self.states[k].to[c] not in kept]
        place = {k: i for i, k in enumerate(kept)}
        self.states = [self.states[k] for k in kept]
        for s in self.states:
            s.to = {c: place[t] for c, t in s.to.items()}

    def log_likelihood(self, written: str) -> float:
        total, at = 0.0, 0
        for c in written:
            w = self._weights[at]
            step = w.get(c) or w["?"]
            total += step[0]
            at = step[1]
        return total + self._weights[at][""][0]


class FormatModel:
    """Scores tokens: log likelihood a character as a credential, less that as an ordinary token."""

    def __init__(self, labelled: Iterable[tuple[str, int]], threshold: float = 0.2):
        labelled = list(labelled)
        self.secret = Automaton(t for t, y in labelled if y)
        self.plain = Automaton(t for t, y in labelled if not y)
        self.threshold = threshold

    def score(self, token: str) -> float:
        written = symbols(token)
        return (self.secret.log_likelihood(written) - self.plain.log_likelihood(written)) / (len(written) + 1)

    def is_secret(self, token: str) -> bool:
        return self.score(token) > self.threshold


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the fixed patterns, by start and then kind."""
    found = []
    low = text.lower()
    if any(w in low for w in _KEYWORDS):
        found += [(m.start(), m.end(), "assign") for m in _ASSIGN.finditer(text) if len(m[2]) >= 8]
    if "AKIA" in text:
        found += [(m.start(), m.end(), "access") for m in _ACCESS.finditer(text) if m.end() - m.start() >= 16]
    found += [(m.start(), m.end(), "hex") for m in _HEX.finditer(text)]
    return sorted(found, key=lambda s: (s[0], KINDS.index(s[2]), s[1]))


def all_spans(text: str, model: FormatModel) -> tuple[list[tuple[int, int, str]], list[tuple[int, int, str]]]:
    """Base spans, and those with the formats found beside them."""
    base = base_spans(text)
    covered, extra = Covered(base), []
    for m in _CANDIDATE.finditer(text):
        a, b = m.span()
        if not covered.meets(a, b) and model.is_secret(m[0]):
            extra.append((a, b, "format"))
    return base, sorted(base + extra, key=lambda s: (s[0], KINDS.index(s[2]), s[1])) if extra else base


def written(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


def redact(text: str, spans: list[tuple[int, int, str]], mark: str = "[SECRET]") -> str:
    """The text with every span replaced."""
    out, at = [], 0
    for a, b, _ in spans:
        if a >= at:
            out += [text[at:a], mark]
        at = max(at, b)
    return "".join([*out, text[at:]])


def scan(docs: DataFrame, key: str = "doc_id", text: str = "text", labelled: list[tuple[str, int]] | None = None) -> DataFrame:
    """Per document: key, n_assign, n_access, n_hex, n_format, base_sha256, spans, redacted."""
    model = FormatModel(labelled or labelled_tokens())
    kind = docs.schema[key].dataType.simpleString()
    names = ["key", "n_assign", "n_access", "n_hex", "n_format", "base_sha256", "spans", "redacted"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for t in b.column(1):
                t = t.as_py() or ""
                base, spans = all_spans(t, model)
                kinds = [k for _, _, k in spans]
                rows.append((*[kinds.count(k) for k in KINDS], hashlib.sha256(written(base).encode()).hexdigest(), written(spans), redact(t, spans) if spans else None))
            columns = list(zip(*rows, strict=True)) if rows else [[]] * 7
            types = [pa.int64()] * 4 + [pa.string()] * 3
            yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array(c, k) for c, k in zip(columns, types, strict=True)]], names)

    schema = f"key {kind}, n_assign long, n_access long, n_hex long, n_format long, base_sha256 string, spans string, redacted string"
    return docs.select(F.col(f"`{key}`"), F.col(f"`{text}`")).mapInArrow(run, schema).withColumnRenamed("key", key)
