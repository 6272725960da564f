"""Personal data: fixed patterns, plus a linear-chain conditional random field.

The field labels tokens (outside; begin and inside of e-mail and phone) from word-shape
features of a token and its neighbours. It is trained on the driver from a small labelled
table by gradient ascent on the exact conditional likelihood, and decoded by Viterbi over
padded numpy batches. Only stretches around tokens with a digit, an at sign or a spelt-out
one can carry a label, so only those (all of them, wherever they stand in a text) are decoded.

Every pattern is linear in the text: an e-mail is read outwards from its at sign, a number
only from the start of its digits, a token is a run of ASCII marks or of other letters, so
that texts without spaces have tokens too.

One narrow pass of Arrow batches; a null text is an empty one and has no spans; repeated
rows are scanned alike; a very long text is cut into stretches, not truncated; extra
columns are ignored, whatever their names; ids may be of any type; an empty table gives an
empty result.
"""

from __future__ import annotations

import hashlib
import random
import re
import zlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Covered

# Kinds in the order that breaks ties, and the base patterns.
#   email  [A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+
#   ip     [0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)
#   card   [0-9]([\x20-]?[0-9])+
#   phone  \+[0-9][\x20().0-9-]+[0-9]
# The forms below find the same spans without trying a run again from each of its characters.
KINDS = ("email", "ip", "card", "phone", "crf_email", "crf_phone")
_LOCAL = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-"
_HOST = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile("[0-9]")
_HOT = re.compile(r"[0-9@]|[(\[{](?:at|dot)[)\]}]")
_TOKEN = re.compile(r"[!-~]+|[^\s!-~]+")
_ASCII = "".join(map(chr, range(33, 127)))
_ASCII_RUN = re.compile(r"[!-~]+")
LABELS = ("O", "B-email", "I-email", "B-phone", "I-phone")
BUCKETS = 1 << 12


def luhn(digits: str) -> bool:
    """The check sum of card numbers."""
    total = 0
    for i, d in enumerate(reversed(digits)):
        n = int(d) * (1 + i % 2)
        total += n - 9 * (n > 9)
    return total % 10 == 0


def emails(text: str) -> Iterator[tuple[int, int]]:
    """Spans of e-mail addresses: leftwards and rightwards from each at sign."""
    until, at = 0, text.find("@")
    while at >= 0:
        start = until + len(text[until:at].rstrip(_LOCAL))
        host = _HOST.match(text, at + 1) if start < at else None
        if host:
            yield start, host.end()
        until = host.end() if host else at + 1
        at = text.find("@", until)


def _octet(part: str) -> bool:
    digits = part.lstrip("0")
    return len(digits) <= 3 and int(digits or "0") <= 255


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the fixed patterns, by start and then kind."""
    found = [(a, b, "email") for a, b in emails(text)]
    if _DIGIT.search(text):
        if "." in text:
            found += [(*m.span(), "ip") for m in _IP.finditer(text) if all(map(_octet, m[0].split(".")))]
        for m in _CARD.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 12 <= len(digits) <= 19 and luhn(digits):
                found.append((*m.span(), "card"))
        if "+" in text:
            found += [(*m.span(), "phone") for m in _PHONE.finditer(text) if 9 <= sum(c.isdigit() for c in m[0]) <= 15]
    return sorted(found, key=lambda s: (s[0], KINDS.index(s[2])))


_SHAPES = str.maketrans({**dict.fromkeys("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "A"), **dict.fromkeys("abcdefghijklmnopqrstuvwxyz", "a"), **dict.fromkeys("0123456789", "0")})
_RUNS = re.compile(r"(.)\1+")
_WORDS = {"at", "dot", "mail", "email", "e-mail", "phone", "tel", "tel.", "call", "fax", "mobile", "version", "license", "item", "page", "no."}
WIDTH = 10
_MEMO: dict[str, list[int]] = {}


def shape(token: str) -> str:
    """Letters to A and a, digits to 0, runs shortened to two."""
    return _RUNS.sub(r"\1\1", token.translate(_SHAPES))[:12]


def _own(token: str) -> list[int]:
    """Feature numbers of a token; those of short tokens are remembered."""
    found = _MEMO.get(token)
    if found is None:
        low = token.lower().strip(".,:;!?")
        digits = sum(c.isdigit() for c in token)
        spelt = next((w for w in ("(at)", "[at]", "{at}", "(dot)", "[dot]", "{dot}") if w in low), "")
        marks = (
            f"s={shape(token)}", f"d={min(digits, 16)}", f"l={min(len(token), 24) // 4}", f"@={'@' in token}", f"at={spelt[1:-1]}", f"dash={min(token.count('-'), 5)}", f"dot={min(token.count('.'), 4)}",
            f"plus={token[:1] == '+'}", f"paren={token[:1] == '('}", f"w={low if low in _WORDS else ''}",
        )
        found = [zlib.crc32(f.encode()) % BUCKETS for f in marks]
        if len(token) <= 32:
            if len(_MEMO) > 100_000:
                _MEMO.clear()
            _MEMO[token] = found
    return found


def token_features(tokens: list[str]) -> np.ndarray:
    """Feature numbers, a row a token: its own, its left and its right neighbour's, each in a table of its own."""
    own = np.array([_own(t) for t in tokens], dtype=np.int32).reshape(len(tokens), WIDTH)
    edge = np.full((1, WIDTH), zlib.crc32(b"edge") % BUCKETS, dtype=np.int32)
    return np.concatenate([own, np.concatenate([edge, own])[: len(own)] + BUCKETS, np.concatenate([own, edge])[1:] + 2 * BUCKETS], axis=1)


def labelled_sentences(count: int = 480, seed: int = 11) -> list[tuple[list[str], list[int]]]:
    """The built-in labelled table: made-up sentences from a seed, a label a token."""
    r = random.Random(seed)
    syllable = "the ing er ion ver sch lich keit tion ment eau que os ar re an on en st ha".split()
    word = lambda: "".join(r.choices(syllable, k=r.randint(1, 3)))
    num = lambda n: "".join(r.choices("0123456789", k=n))
    name = lambda: word() + r.choice(["", ".", "_"]) + word() + r.choice(["", "", "." + num(2), num(2)])
    host = lambda: word() + r.choice(["", num(1)]) + r.choice([".example.com", ".org", ".example.net"])
    end = lambda: r.choice(["", "", ".", ",", "!!", "***"])
    at = lambda: r.choice(["(at)", "[at]", "{at}"])
    dot = lambda: r.choice(["(dot)", "[dot]", "{dot}"])
    mail = lambda *tokens: [(t, 2 if i else 1) for i, t in enumerate(tokens)]
    phone = lambda *tokens: [(t, 4 if i else 3) for i, t in enumerate(tokens)]
    special = (
        lambda: mail(name() + "@" + host() + end()), lambda: mail(name(), "@", host() + end()), lambda: mail(name() + at() + host() + end()), lambda: mail(name(), at(), host() + end()),
        lambda: mail(name(), at(), word(), dot(), r.choice(["com", "org", "net", "de"]) + end()), lambda: mail(name() + at() + word() + dot() + r.choice(["com", "org", "net", "de"]) + end()),
        lambda: mail(name(), at(), word() + num(1), dot(), "example", dot(), "com" + end()),
        lambda: phone("+" + num(1), "(" + num(3) + ")", num(3) + "-" + num(4) + end()), lambda: phone("(" + num(3) + ")", num(3) + "-" + num(4) + end()), lambda: phone(num(3) + "-" + num(3) + "-" + num(4) + end()),
        lambda: phone(num(3) + "." + num(3) + "." + num(4) + end()), lambda: phone(num(3) + "/" + num(3) + "-" + num(4) + end()), lambda: phone("(" + num(3) + ")" + num(3) + "-" + num(4) + end()),
        lambda: [(r.choice(["call", "phone", "tel.", "Tel:"]), 0), *phone(num(3), num(3), num(4) + end())], lambda: phone(num(3), num(3) + "-" + num(4) + end()),
    )
    plain = (
        lambda: [(num(16) + end(), 0)], lambda: [(num(16), 0), (num(16) + end(), 0)], lambda: [(".".join(num(r.randint(1, 3)) for _ in range(4)) + end(), 0)], lambda: [("version", 0), (num(1) + "." + num(1) + ".", 0)], lambda: [("4.0.", 0)], lambda: [("20" + num(2) + "-" + num(2) + "-" + num(2) + end(), 0)],
        lambda: [(num(r.randint(1, 8)) + end(), 0)], lambda: [('"' + "".join(r.choices("0123456789abcdef", k=40)) + '"' + end(), 0)], lambda: [("AKIA" + "".join(r.choices("ABCDEFGH0123456789", k=16)), 0)], lambda: [("@" + word(), 0)], lambda: [(num(2) + ":" + num(2), 0)], lambda: [(num(1) + "," + num(3) + "," + num(3), 0)],
        lambda: [(num(3) + "-" + num(2), 0)], lambda: [("(" + num(r.choice((1, 2, 4))) + ")", 0)], lambda: [(num(4) + "-" + num(4) + "-" + num(4) + "-" + num(4), 0)], lambda: [("(" + num(3) + ")", 0)],
        lambda: [(num(r.randint(1, 4)), 0), (num(r.randint(1, 4)) + end(), 0)], lambda: [("978-" + num(1) + "-" + num(3) + "-" + num(5) + "-" + num(1), 0)], lambda: [(num(3) + "." + num(2) + end(), 0)],
    )
    out = []
    for i in range(count):
        parts = [(word() + end(), 0) for _ in range(r.randint(0, 2))]
        for k in range(r.randint(1, 2)):
            parts += r.choice(special if (i + k) % 2 else plain)() + [(word() + end(), 0) for _ in range(r.choice((0, 1, 1, 2, 3)))]
        out.append(([t for t, _ in parts], [y for _, y in parts]))
    return out


class ChainField:
    """Linear-chain conditional random field with hashed features."""

    def __init__(self, labelled: Iterable[tuple[list[str], list[int]]], steps: int = 150, rate: float = 0.3, decay: float = 1e-4):
        k = len(LABELS)
        self.emit, self.move = np.zeros((3 * BUCKETS, k)), np.zeros((k, k))
        rows = [(token_features(t), np.array(y)) for t, y in labelled if t]
        longest = max((len(y) for _, y in rows), default=1)
        x = np.zeros((len(rows), longest, 3 * WIDTH), dtype=np.int32)
        mask, gold = np.zeros((len(rows), longest), dtype=bool), np.zeros((len(rows), longest), dtype=int)
        for i, (f, y) in enumerate(rows):
            x[i, : len(y)], mask[i, : len(y)], gold[i, : len(y)] = f, True, y
        squares_e, squares_m = np.full_like(self.emit, 1e-8), np.full_like(self.move, 1e-8)
        for _ in range(steps if rows else 0):
            unary, pair = self._marginals(x, mask)
            unary[np.arange(len(rows))[:, None], np.arange(longest)[None], gold] -= 1
            unary[~mask] = 0
            grad = np.zeros_like(self.emit)
            np.add.at(grad, x[mask].reshape(-1), np.repeat(unary[mask], 3 * WIDTH, axis=0))
            both = mask[:, 1:] & mask[:, :-1]
            np.subtract.at(pair, (gold[:, :-1][both], gold[:, 1:][both]), 1)
            grad, pair = grad / len(rows) + decay * self.emit, pair / len(rows) + decay * self.move
            squares_e += grad**2
            squares_m += pair**2
            self.emit -= rate * grad / np.sqrt(squares_e)
            self.move -= rate * pair / np.sqrt(squares_m)

    def _scores(self, x: np.ndarray) -> np.ndarray:
        return self.emit[x].sum(axis=2)

    def _marginals(self, x: np.ndarray, mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Label probabilities a token, and expected label pairs in all, by forward-backward."""
        s = np.where(mask[:, :, None], self._scores(x), 0.0)
        n, length, k = s.shape
        soft = lambda a, axis: (top := a.max(axis=axis, keepdims=True)).squeeze(axis) + np.log(np.exp(a - top).sum(axis=axis))
        ahead, back = np.zeros_like(s), np.zeros_like(s)
        ahead[:, 0] = s[:, 0]
        for t in range(1, length):
            step = soft(ahead[:, t - 1, :, None] + self.move, 1) + s[:, t]
            ahead[:, t] = np.where(mask[:, t, None], step, ahead[:, t - 1])
        for t in range(length - 2, -1, -1):
            step = soft(self.move + (s[:, t + 1] + back[:, t + 1])[:, None, :], 2)
            back[:, t] = np.where(mask[:, t + 1, None], step, 0.0)
        total = soft(ahead[:, -1], 1)
        unary = np.exp(ahead + back - total[:, None, None])
        pair = np.zeros((k, k))
        for t in range(1, length):
            joint = np.exp(ahead[:, t - 1, :, None] + self.move + (s[:, t] + back[:, t])[:, None, :] - total[:, None, None])
            pair += joint[mask[:, t]].sum(axis=0)
        return unary, pair

    def decode(self, batches: list[list[str]], size: int = 512) -> list[np.ndarray]:
        """Best labels of each stretch: Viterbi over batches of stretches of like length."""
        order = sorted(range(len(batches)), key=lambda i: len(batches[i]))
        out: list[np.ndarray] = [np.zeros(0, int)] * len(batches)
        for at in range(0, len(order), size):
            some = [i for i in order[at : at + size] if batches[i]]
            if not some:
                continue
            longest = max(len(batches[i]) for i in some)
            s = np.zeros((len(some), longest, len(LABELS)))
            for j, i in enumerate(some):
                s[j, : len(batches[i])] = self.emit[token_features(batches[i])].sum(axis=1)
            lengths = np.array([len(batches[i]) for i in some])
            best, back = s[:, 0], np.zeros(s.shape, dtype=np.int8)
            for t in range(1, longest):
                step = best[:, :, None] + self.move
                inside = (lengths > t)[:, None]
                back[:, t] = np.where(inside, step.argmax(axis=1), np.arange(len(LABELS)))
                best = np.where(inside, step.max(axis=1) + s[:, t], best)
            now = best.argmax(axis=1)
            path = np.zeros((len(some), longest), dtype=int)
            for t in range(longest - 1, -1, -1):
                path[:, t] = now
                now = back[np.arange(len(some)), t, now]
            for j, i in enumerate(some):
                out[i] = path[j, : lengths[j]]
        return out


def stretches(text: str, reach: int = 2, longest: int = 256) -> list[list[tuple[int, int]]]:
    """Token spans around every trigger, joined where they meet; cut at ``longest`` tokens."""
    out: list[list[tuple[int, int]]] = []
    until, hit = 0, _HOT.search(text)
    while hit:
        a = until + len(text[until : hit.start()].rstrip(_ASCII))
        b = _ASCII_RUN.match(text, hit.start()).end()
        from_ = max(until, a - 96)
        before = [(from_ + x.start(), from_ + x.end()) for x in _TOKEN.finditer(text[from_:a])][-reach:]
        joins = bool(out) and (not before or before[0][0] <= out[-1][-1][1] + 1)
        near = [s for s in before if not out or s[0] >= out[-1][-1][1]] + [(a, b)]
        if joins and len(out[-1]) < longest:
            out[-1] += near
        else:
            out.append(near)
        until, hit = b, _HOT.search(text, b)
    for s in out:
        tail = text[s[-1][1] : s[-1][1] + 96]
        s += [(s[-1][1] + x.start(), s[-1][1] + x.end()) for x in list(_TOKEN.finditer(tail))[:reach]]
    return out


_TRIM = ".,:;!?*#$%&|\"'<>)]}"
_AT, _DOT = re.compile(r"@|[(\[{]at[)\]}]"), re.compile(r"\.|[(\[{]dot[)\]}]")


def _entities(text: str, spans: list[tuple[int, int]], labels: np.ndarray) -> Iterator[tuple[int, int, str]]:
    at = 0
    while at < len(spans):
        y, end = int(labels[at]), at + 1
        inside = y + y % 2  # the label that goes on with what y has begun
        while y and end < len(spans) and labels[end] == inside:
            end += 1
        if y:
            a, b = spans[at][0], spans[end - 1][1]
            while b > a and text[b - 1] in _TRIM and not _DOT.fullmatch(text[max(a, b - 5) : b]) and not _AT.fullmatch(text[max(a, b - 4) : b]):
                b -= 1
            kind, found = LABELS[inside][2:], text[a:b]
            if (kind == "email" and _AT.search(found) and _DOT.search(found)) or (kind == "phone" and 9 <= sum(c.isdigit() for c in found) <= 15):
                yield a, b, "crf_" + kind
        at = end


def all_spans(texts: list[str], model: ChainField) -> list[tuple[list[tuple[int, int, str]], list[tuple[int, int, str]]]]:
    """Per text: base spans, and those with what the field adds where no base span is."""
    base = [base_spans(t) for t in texts]
    covered = [Covered(b) for b in base]
    parts = [(i, s) for i, t in enumerate(texts) for s in stretches(t)]
    found = model.decode([[texts[i][a:b] for a, b in s] for i, s in parts])
    extra: list[set[tuple[int, int, str]]] = [set() for _ in texts]
    for (i, spans), labels in zip(parts, found, strict=True):
        extra[i].update((a, b, kind) for a, b, kind in _entities(texts[i], spans, labels) if not covered[i].meets(a, b))
    return [(b, sorted([*b, *x], key=lambda s: (s[0], KINDS.index(s[2]), s[1]))) for b, x in zip(base, extra, strict=True)]


def written(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


def scan(docs: DataFrame, key: str = "doc_id", text: str = "text", labelled: list[tuple[list[str], list[int]]] | None = None) -> DataFrame:
    """Per document: key, n_email, n_ip, n_card, n_phone, n_crf, base_sha256, spans, redacted, has_personal_data."""
    from .secrets import redact

    model = ChainField(labelled or labelled_sentences())
    kind = docs.schema[key].dataType.simpleString()
    names = ["key", "n_email", "n_ip", "n_card", "n_phone", "n_crf", "base_sha256", "spans", "redacted"]
    types = [pa.int64()] * 5 + [pa.string()] * 3

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 512):
                b = whole.slice(at, 512)
                texts = [t or "" for t in b.column(1).to_pylist()]
                rows = []
                for t, (base, spans) in zip(texts, all_spans(texts, model), strict=True):
                    kinds = [k for _, _, k in base]
                    counts = [kinds.count(k) for k in KINDS[:4]]
                    rows.append((*counts, len(spans) - len(base), hashlib.sha256(written(base).encode()).hexdigest(), written(spans), redact(t, spans, "[PERSONAL]") if spans else None))
                yield pa.RecordBatch.from_arrays([b.column(0), *[pa.array(c, k) for c, k in zip(zip(*rows, strict=True), types, strict=True)]], names)

    schema = f"key {kind}, n_email long, n_ip long, n_card long, n_phone long, n_crf long, base_sha256 string, spans string, redacted string"
    found = docs.select(F.col(f"`{key}`"), F.col(f"`{text}`")).mapInArrow(run, schema)
    return found.withColumnRenamed("key", key).withColumn("has_personal_data", F.col("spans") != "")
