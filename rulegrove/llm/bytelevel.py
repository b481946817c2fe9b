"""Byte-level BPE from a tokenizer file: certain cuts, pre-tokens, forced byte pairs, pieces.

A text is cut three times, always at places that no piece can cross:
at special strings; into pre-tokens, by the tokenizer's own pattern; and inside a
pre-token between any two bytes that stand next to each other inside no
vocabulary token, as nothing can be merged over such a pair. The fragments are
encoded by themselves and their ids concatenated.

Pre-tokens never reach over a space that a visible character follows, so texts
are first cut there into units, and what a unit gives is remembered: the same
three cuts are made once for each distinct unit that a worker still knows.
"""

from __future__ import annotations

import heapq
import json
import re
from array import array
from functools import lru_cache
from itertools import chain, pairwise

import tiktoken
from tokenizers import Tokenizer

#: Distinct keys a worker remembers before it starts again; bounds its memory. Longer keys than this are not kept.
CACHE_KEYS, CACHE_KEY_CHARS = 600_000, 256
#: Units whose ids a worker remembers; fewer, as workers of a pipeline keep them beside what other stages hold.
UNIT_KEYS = 200_000
#: Up to here Python's and the library's Unicode tables agree; other characters are split by the library's pre-tokenizer.
EXOTIC = re.compile(r"[ɐ-\U0010ffff]")
# White space, letters and numbers below U+0250 as the library has them, and the pre-token pattern of byte-level BPE.
SPACE = r"\t-\r \x85\xa0"
LETTER, NUMBER = r"[^\W\d_²³¹¼½¾]", r"[\d²³¹¼½¾]"
PRE_TOKEN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
WORDS = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d| ?{LETTER}+| ?{NUMBER}+| ?(?:[^\w{SPACE}]|_)+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+")
CUT = re.compile(rf"(?= [^{SPACE}ɐ-\U0010ffff])")
VISIBLE = re.compile(rf"[^{SPACE}ɐ-\U0010ffff]")
#: From this many bytes on pieces are merged with a heap.
LONG = 48


def byte_alphabet() -> list[str]:
    """The character that stands for each byte: itself if printable Latin-1, else the next from U+0100 on."""
    out, spare = [], 0x100
    for b in range(256):
        if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255:
            out.append(chr(b))
        else:
            out.append(chr(spare))
            spare += 1
    return out


ALPHABET = byte_alphabet()
FROM_ALPHABET = {c: b for b, c in enumerate(ALPHABET)}


class Remembered(dict):
    """A bounded table of what `make` gives for a key: once it is full, keys not asked for since the last time go."""

    def __init__(self, make, most: int = CACHE_KEYS):
        super().__init__()
        self.make, self.most, self.old = make, most, {}

    def __missing__(self, key):
        got = self.old.pop(key, self)
        if got is self:
            got = self.make(key)
            if len(key) > CACHE_KEY_CHARS:
                return got
        if len(self) >= self.most:
            self.old = dict(self)
            self.clear()
        self[key] = got
        return got


class ByteBpe:
    """Cuts, ids and piece counts of byte-level BPE, equal to the library's; `path` is the tokenizer's JSON file."""

    def __init__(self, path: str):
        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab = spec["model"]["vocab"]
        self.special_id = {t["content"]: t["id"] for t in spec["added_tokens"]}
        longest_first = sorted(self.special_id, key=len, reverse=True)
        self.special = re.compile("(" + "|".join(map(re.escape, longest_first)) + ")") if longest_first else None
        self.bytes_of = {i: bytes(FROM_ALPHABET[c] for c in t) for t, i in vocab.items() if t not in self.special_id}
        inside = {t[k : k + 2] for t in self.bytes_of.values() for k in range(len(t) - 1)}
        self.forced = frozenset((a, b) for a in range(256) for b in range(256) if bytes((a, b)) not in inside)
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in spec["model"]["merges"]]
        #: (left, right) -> (rank, what they become); symbols are vocabulary ids.
        self.merge = {(vocab[a], vocab[b]): (k, vocab[a + b]) for k, (a, b) in enumerate(merges)}
        self.symbol = [vocab.get(c, -1) for c in ALPHABET]
        ranks = {v: i for i, v in self.bytes_of.items()}
        if all(made == 256 + k for k, (_, made) in enumerate(self.merge.values())):
            # ids follow the order of merges, so a rank encoder gives the same pieces, faster
            self.piece = tiktoken.Encoding("ranks", pat_str=PRE_TOKEN, mergeable_ranks=ranks, special_tokens={})._core_bpe.encode_single_piece
        else:
            self.piece = self.merged
        self.bytes_of |= {i: t.encode() for t, i in self.special_id.items()}

    def around_specials(self, text: str) -> list[str]:
        """The text cut at special strings; those stand at the odd places."""
        return self.special.split(text) if self.special else [text]

    def pre_tokens(self, text: str) -> list[str]:
        """Pre-tokens of a text without special strings."""
        if text.isascii() or not EXOTIC.search(text):
            return WORDS.findall(text)
        return [t for part in CUT.split(text) if part for t in (self.by_library(part) if EXOTIC.search(part) else WORDS.findall(part))]

    def by_library(self, part: str) -> list[str]:
        return [bytes(map(FROM_ALPHABET.__getitem__, t)).decode("utf-8", "surrogateescape") for t, _ in self.library.pre_tokenizer.pre_tokenize_str(part)]

    def fragments(self, raw: bytes) -> list[bytes]:
        """A pre-token cut at every forced pair."""
        pairs = zip(raw, raw[1:])
        if self.forced.isdisjoint(zip(raw, raw[1:])):
            return [raw]
        return [raw[x:y] for x, y in pairwise([0, *(k for k, p in enumerate(pairs, 1) if p in self.forced), len(raw)])]

    def merged(self, raw: bytes) -> list[int]:
        """Symbols of a fragment after all merges: the least rank first, leftmost if equal."""
        symbols = [self.symbol[b] for b in raw]
        return self._merged_long(symbols) if len(symbols) >= LONG else self._merged_short(symbols)

    def _merged_short(self, symbols: list[int]) -> list[int]:
        merge = self.merge
        while len(symbols) > 1:
            least, at, made = 1 << 30, -1, -1
            for k, pair in enumerate(pairwise(symbols)):
                if (got := merge.get(pair)) and got[0] < least:
                    (least, made), at = got, k
            if at < 0:
                break
            symbols[at : at + 2] = [made]
        return symbols

    def _merged_long(self, symbols: list[int]) -> list[int]:
        n = len(symbols)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [(got[0], k, pair) for k, pair in enumerate(pairwise(symbols)) if (got := self.merge.get(pair))]
        heapq.heapify(heap)
        while heap:
            _, k, pair = heapq.heappop(heap)
            r = after[k]
            if r >= n or (symbols[k], symbols[r]) != pair:
                continue  # one of the two has become part of another symbol since
            symbols[k], symbols[r] = self.merge[pair][1], -1
            after[k] = after[r]
            if after[k] < n:
                before[after[k]] = k
            for a in (before[k], k):
                if a >= 0 and (b := after[a]) < n and (got := self.merge.get(both := (symbols[a], symbols[b]))):
                    heapq.heappush(heap, (got[0], a, both))
        return [s for s in symbols if s >= 0]

    def n_pieces(self, pre_token: str) -> int:
        """How many pieces a pre-token has; only the symbols of one fragment at a time are ever there."""
        return sum(len(self.merged(f)) for f in self.fragments(pre_token.encode("utf-8", "surrogateescape")))

    def unit(self, text: str) -> list[int]:
        """Ids of a part of a text: its pre-tokens' fragments, encoded one by one."""
        return [*chain.from_iterable(self.piece(f) for t in self.pre_tokens(text) for f in self.fragments(t.encode("utf-8", "surrogateescape")))]


@lru_cache(maxsize=4)
def byte_bpe(path: str) -> ByteBpe:
    return ByteBpe(path)


class UnitEncoder:
    """Packed ids of texts; units are remembered without their leading space."""

    def __init__(self, bpe: ByteBpe):
        self.bpe = bpe
        self.code = "H" if max(bpe.bytes_of) < 1 << 16 else "I"
        self.known = Remembered(self._unit, UNIT_KEYS)

    def pack(self, ids: list[int]) -> bytes:
        return array(self.code, ids).tobytes()

    def _unit(self, key: str) -> bytes | None:
        """None if a space before the key is no certain cut."""
        return self.pack(self.bpe.unit(" " + key)) if VISIBLE.match(key) else None

    def _plain(self, text: str) -> bytes:
        first, *rest = text.split(" ")
        got = [*map(self.known.__getitem__, rest)]
        if None in got:
            first, *rest = CUT.split(text)
            got = [self.known[part[1:]] for part in rest]
        return b"".join([self.pack(self.bpe.unit(first)), *got])

    def encode(self, text: str) -> array:
        parts = self.bpe.around_specials(text)
        packed = b"".join(self.pack([self.bpe.special_id[p]]) if k % 2 else self._plain(p) for k, p in enumerate(parts))
        return array(self.code, packed)


@lru_cache(maxsize=4)
def unit_encoder(path: str) -> UnitEncoder:
    return UnitEncoder(byte_bpe(path))
