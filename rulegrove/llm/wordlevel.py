"""Word BPE with word ends from a tokenizer file: lower case, white space dropped.

Words are letters only, or a sign, or a digit; pieces never cross them. A word
of plain letters goes to a rank encoder: the last byte of a word, which has
tokens of its own, is written as another byte there (A-Z for a-z, 0-63 for
128-191), which letters leave free. All else goes to the library.
"""

from __future__ import annotations

import json
import re
from array import array
from functools import lru_cache

import tiktoken
from tokenizers import Tokenizer

from .bytelevel import ALPHABET, EXOTIC, PRE_TOKEN, Remembered

#: A sign right before a comma or full stop joins it in one word, and Python's white space that the library has as signs: such texts are not split early.
ODD = re.compile(r"[^\w\s][.,](?:\s|$)|_[.,]|[\x1c-\x1f]")
END = "</w>"


def ending(raw: bytes) -> bytes:
    last = raw[-1]
    return raw[:-1] + bytes([last - 32 if last < 128 else last - 128])


class WordBpe:
    def __init__(self, path: str):
        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.special = [t["content"] for t in spec["added_tokens"]]
        self.n_ids = 1 + max(max(model["vocab"].values()), *(t["id"] for t in spec["added_tokens"]))
        back = {c: b for b, c in enumerate(ALPHABET)}
        letters = {*range(ord("a"), ord("z") + 1), *range(128, 192), *range(0xC3, 0xCA)}
        ranks, order = {}, []
        for token, i in model["vocab"].items():
            body = token.removesuffix(END)
            raw = bytes(back.get(c, 0) for c in body)
            if raw and letters.issuperset(raw) and not (token != body and raw[-1] >= 0xC0):
                ranks[ending(raw) if token != body else raw] = i
        for m in model["merges"]:
            a, b = m if isinstance(m, list) else m.split(" ")
            order.append(model["vocab"][a + b])
        free = iter(range(-1, -300, -1))
        self.fast = order == sorted(order)
        if self.fast:
            spare = self.n_ids
            for b in range(256):
                if bytes([b]) not in ranks:
                    ranks[bytes([b])] = spare - next(free)
            self.piece = tiktoken.Encoding("words", pat_str=PRE_TOKEN, mergeable_ranks=ranks, special_tokens={})._core_bpe.encode_single_piece
        self.code = "H" if self.n_ids <= 1 << 16 else "I"
        self.units = Remembered(self.unit)

    def unit(self, word: str) -> bytes:
        """Packed ids of a part between white space, in lower case."""
        if self.fast and word.isalpha() and not EXOTIC.search(word) and "ª" not in word and "º" not in word and "µ" not in word:
            return array(self.code, self.piece(ending(word.encode()))).tobytes()
        return self.full(word)

    def full(self, text: str) -> bytes:
        return array(self.code, self.library.encode(text, add_special_tokens=False).ids).tobytes()

    def packed(self, text: str) -> bytes:
        """Ids of a whole text as native unsigned 16-bit integers, or 32-bit ones if the vocabulary needs them."""
        if EXOTIC.search(text) or ODD.search(text) or any(s in text for s in self.special):
            return self.full(text)
        words = text.lower().replace(". ", " . ").replace(", ", " , ").replace(".\n", " .\n").split()
        return b"".join(map(self.units.__getitem__, words))


@lru_cache(maxsize=2)
def word_bpe(path: str) -> WordBpe:
    return WordBpe(path)
