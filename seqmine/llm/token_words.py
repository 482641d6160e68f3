"""Token ids of whole texts by the word-end BPE tokenizer, through a bounded cache of its token groups.

The tokenizer lower-cases, drops white space and splits texts into letters, single digits and runs of marks; merges
stay inside a group. Texts of plain Latin letters are split the same way here and each group's ids are kept; any
other text goes to the library as it is. Tests compare with the library on whole texts."""

from __future__ import annotations

import os
import re
from functools import lru_cache

import numpy as np

#: Entries in each generation of a worker's cache, and the longest group, in characters, that stays known.
CACHE_GROUPS, LONGEST = 150_000, 64
#: Characters of texts whose groups are looked up together.
TOGETHER = 3_000_000
#: Anything for which case, composition or character class might be judged differently elsewhere.
_UNUSUAL = re.compile("[^\x00-\x1b\x20-\x7eÀ-ÖØ-öø-ÿ]|<\\|")
# Fixed value: the tokenizer's own split, for texts without unusual characters.
_GROUPS = re.compile("'(?:s|t|re|ve|m|ll|d)|[a-zß-öø-ÿ]+|[0-9]|[^\\sa-zß-öø-ÿ0-9]+")


@lru_cache(maxsize=4)
def _tokenizer(path: str):
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path)


class WordTokens:
    """Encoder of many texts: ``ids(texts)`` gives little-endian unsigned 32-bit ids as bytes.

    Two generations of known groups: a young one that turns old when it is full, and groups used again come back."""

    def __init__(self, path: str):
        self.tokenizer = _tokenizer(path)
        self.merges = self.tokenizer.model
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}
        self.packed = [i.to_bytes(4, "little") for i in range(max(self.tokenizer.get_vocab().values()) + 1)]
        # Printable bytes of Latin-1 stand for themselves, the others for the characters from 256 on.
        plain = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
        others = iter(range(256, 512))
        self.stand_in = [chr(b) if b in plain else chr(next(others)) for b in range(256)]

    def _group(self, group: str) -> bytes:
        """A group goes straight to the merges, as the characters that stand for its bytes."""
        known = group.isascii() and group.isprintable()
        return b"".join([self.packed[t.id] for t in self.merges.tokenize(group if known else "".join([self.stand_in[b] for b in group.encode()]))])

    def _whole(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def learn(self, groups: set[str]) -> list[str]:
        """Learn all groups not known yet; returns those too long to stay known."""
        if len(self.young) > CACHE_GROUPS:
            self.old, self.young = self.young, {}
        young, old = self.young, self.old
        missing = groups.difference(young)
        again = missing.intersection(old)
        young.update(zip(again, map(old.__getitem__, again), strict=True))
        new = missing - again
        young.update(zip(new, map(self._group, new), strict=True))
        return [g for g in new if len(g) > LONGEST]

    def ids(self, texts: list[str]) -> list[bytes]:
        """Some megabytes at a time, so that the groups of a batch are never all split at once."""
        out: list[bytes] = []
        waiting: list[list[str] | str] = []
        size = 0
        for k, text in enumerate(texts, 1):
            waiting.append(text if _UNUSUAL.search(text) else _GROUPS.findall(text.lower()))
            size += len(text)
            if size > TOGETHER or k == len(texts):
                long = self.learn(set().union(*[w for w in waiting if isinstance(w, list)]))
                get = self.young.__getitem__
                out += [b"".join(map(get, w)) if isinstance(w, list) else self._whole(w) for w in waiting]
                for g in long:
                    del self.young[g]
                waiting, size = [], 0
        return out


@lru_cache(maxsize=2)
def word_tokens(path: str) -> WordTokens:
    return WordTokens(path)
