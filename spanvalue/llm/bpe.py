"""Byte-pair encoding: token counts by heap merging, and cached library encoding.

Texts are cut before single spaces that follow a non-space character. The pre-tokeniser
always ends a piece there, so each chunk encodes alike wherever it stands, and a worker
keeps what it learnt of a chunk. Caches are bounded in bytes and hold short strings only, so
a worker's memory is bounded where words are long or texts have no spaces, too.
"""

from __future__ import annotations

import heapq
import json
import regex

# White space, which before a space forbids the plain cut.
_GAPS = [c + " " for c in " \n\t\r\x0b\x0c"]
_WIDE_GAPS = [c + " " for c in "\x85\xa0\u1680\u2000\u2001\u2002\u2003\u2004\u2005\u2006\u2007\u2008\u2009\u200a\u2028\u2029\u202f\u205f\u3000"]
_SPLIT = regex.compile(r"(?<=\S) ")

# The pre-tokenising pattern of the byte-level vocabulary.
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def _plain_cut(text: str) -> bool:
    """Every space of the text follows a character that is no white space."""
    if text[:1] == " " or any(g in text for g in _GAPS):
        return False
    return text.isascii() or not any(g in text for g in _WIDE_GAPS)


def chunks(text: str) -> list[str]:
    """Pieces of ``text`` without the space that each but the first begins with."""
    return text.split(" ") if _plain_cut(text) else _SPLIT.split(text)


def byte_symbols() -> dict[int, str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return {b: chr(b) if b in plain else chr(next(spare)) for b in range(256)}


class PairMerger:
    """Counts the tokens of a piece: initial symbols minus merges."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab = spec["model"]["vocab"]
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in spec["model"]["merges"]]
        self.rank = {(vocab[a], vocab[b]): (r, vocab[a + b]) for r, (a, b) in enumerate(pairs)}
        self.byte = [vocab[c] for _, c in sorted(byte_symbols().items())]
        self.special = sorted((t["content"] for t in spec["added_tokens"]), key=len, reverse=True)

    def count(self, piece: bytes) -> int:
        symbols = [self.byte[b] for b in piece]
        n = len(symbols)
        if n < 2:
            return n
        rank, left = self.rank, n
        before, after = list(range(-1, n - 1)), [*range(1, n), -1]
        heap = []
        for i in range(n - 1):
            if found := rank.get((symbols[i], symbols[i + 1])):
                heap.append((found[0], i, found[1]))
        heapq.heapify(heap)
        while heap:
            order, i, made = heapq.heappop(heap)
            j = after[i]
            if symbols[i] < 0 or j < 0:
                continue
            found = rank.get((symbols[i], symbols[j]))
            if found is None or found[0] != order:
                continue  # one of the pair has since been merged away
            symbols[i], symbols[j] = made, -1
            k = after[i] = after[j]
            left -= 1
            if k >= 0:
                before[k] = i
                if found := rank.get((made, symbols[k])):
                    heapq.heappush(heap, (found[0], i, found[1]))
            k = before[i]
            if k >= 0 and (found := rank.get((symbols[k], made))):
                heapq.heappush(heap, (found[0], k, found[1]))
        return left


#: Pieces and chunks of more characters are not remembered.
LONGEST = 64


class Memory(dict):
    """A table of short strings that is emptied before it holds more than ``room`` bytes (string, value and entry)."""

    ENTRY = 160

    def __init__(self, room: int):
        super().__init__()
        self.room, self.used = room, 0

    def keep(self, text: str, value) -> None:
        if len(text) > LONGEST:
            return
        size = self.ENTRY + len(text) + (len(value) if isinstance(value, bytes) else 0)
        if self.used + size > self.room:
            self.clear()
            self.used = 0
        self.used += size
        self[text] = value


class ChunkTable(Memory):
    """The table of chunks, with those of the batch at hand in ``extra`` until ``settle`` takes the short ones over."""

    def __init__(self, room: int):
        super().__init__(room)
        self.extra: dict[str, bytes] = {}

    def __missing__(self, chunk: str) -> bytes:
        return self.extra[chunk]

    def settle(self) -> None:
        new = self.extra
        if new and max(map(len, new)) > LONGEST:
            new = {c: v for c, v in new.items() if len(c) <= LONGEST}
        size = self.ENTRY * len(new) + sum(map(len, new)) + sum(map(len, new.values()))
        if self.used + size <= self.room:
            self.update(new)
            self.used += size
        else:
            for c, ids in new.items():
                self.keep(c, ids)
        self.extra = {}


class TokenCounter:
    """Token counts of texts; special strings count as one token, as the library has it by default."""

    def __init__(self, path: str, room: int = 150 << 20):
        """``room``: bytes of each of two caches, of pieces and of chunks; 0 turns them off."""
        self.merger = PairMerger(path)
        self.pieces = regex.compile(PIECES)
        self.special = regex.compile("|".join(map(regex.escape, self.merger.special))) if self.merger.special else None
        self.of_piece = Memory(room)
        outer = self

        class Chunks(Memory):
            def __missing__(self, chunk: str) -> int:
                n = outer.chunk(" " + chunk)
                self.keep(chunk, n)
                return n

        self.of_chunk = Chunks(room)

    def chunk(self, chunk: str) -> int:
        known, n = self.of_piece, 0
        for piece in self.pieces.findall(chunk):
            found = known.get(piece)
            if found is None:
                found = self.merger.count(piece.encode())
                known.keep(piece, found)
            n += found
        return n

    def _plain(self, text: str) -> int:
        if not text:
            return 0
        first, *rest = chunks(text)
        return self.chunk(first) + sum(map(self.of_chunk.__getitem__, rest))

    def count(self, text: str) -> int:
        if self.special is None or not any(s in text for s in self.merger.special):
            return self._plain(text)
        plain = self.special.split(text)
        return len(plain) - 1 + sum(map(self._plain, plain))


class CachedEncoder:
    """Ids of texts by the tokenizers library, remembered by chunk as bytes of little-endian unsigned 32-bit ids."""

    def __init__(self, path: str, room: int = 220 << 20):
        """``room``: bytes of each of two caches, of first chunks and (twice that) of others; 0 turns them off."""
        import os

        import numpy as np

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.size = self.library.get_vocab_size()
        self.lengths = np.zeros(self.size, dtype=np.int64)  # bytes of each token: a symbol stands for a byte
        for token, i in self.library.get_vocab().items():
            self.lengths[i] = len(token)
        self.special = [t.content for t in self.library.get_added_tokens_decoder().values()]
        self.of_piece, self.of_chunk = Memory(room >> 4), ChunkTable(2 * room)

    def _library(self, texts: list[str]) -> list[bytes]:
        """Ids of texts. Those that begin with a space and a non-space and end in a non-space are encoded in one text, as they cannot merge; token lengths tell them apart."""
        import numpy as np

        out: dict[int, bytes] = {}
        joined = [i for i, t in enumerate(texts) if len(t) > 1 and t[0] == " " and not t[1].isspace() and not t[-1].isspace()]
        whole = "".join([texts[i] for i in joined])
        if any(s in whole for s in self.special):
            joined = [i for i in joined if not any(s in texts[i] for s in self.special)]
            whole = "".join([texts[i] for i in joined])
        if joined:
            (e,) = self.library.encode_batch_fast([whole], add_special_tokens=False)
            ids = np.array(e.ids, dtype="<u4")
            ends = np.searchsorted(np.cumsum(self.lengths[ids]), np.cumsum([len(texts[i].encode()) for i in joined])) + 1
            raw, ends = ids.tobytes(), (4 * ends).tolist()
            out.update(zip(joined, map(raw.__getitem__, map(slice, [0, *ends], ends)), strict=True))
        rest = [i for i in range(len(texts)) if i not in out]
        for i, e in zip(rest, self.library.encode_batch_fast([texts[i] for i in rest], add_special_tokens=False), strict=True):
            out[i] = np.array(e.ids, dtype="<u4").tobytes()
        return [out[i] for i in range(len(texts))]

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text."""
        known, first = self.of_chunk, self.of_piece
        odd = {i for i, t in enumerate(texts) if any(s in t for s in self.special)}
        parts = [[""] if i in odd or not t else chunks(t) for i, t in enumerate(texts)]
        fresh = [c for c in set().union(*[p[1:] for p in parts]) if c not in known]
        heads = list({p[0] for p in parts if p[0] and p[0] not in first})
        new = self._library([*heads, *[" " + c for c in fresh]])
        made = dict(zip(heads, new, strict=False))
        known.extra = dict(zip(fresh, new[len(heads) :], strict=True))
        out = []
        for i, (head, *rest) in enumerate(parts):
            if i in odd:
                out.append(self._library([texts[i]])[0])
            else:
                begin = (made[head] if head in made else first[head]) if head else b""
                out.append(b"".join([begin, *map(known.__getitem__, rest)]))
        for head, ids in made.items():
            first.keep(head, ids)
        known.settle()
        return out
