"""Ids of the public byte-level BPE vocabulary, through the ``tokenizers`` library.

The library spends most of its time merging words it has met before.  Here each
worker remembers the ids of the words it has seen (two generations of a bounded
size) and asks the library for the unseen ones of an Arrow batch together.

A text may be cut before a single space or line feed that stands between two
characters which are not white space: the split pattern of the vocabulary never
crosses such a place.  Texts with any other white space go to the library whole.
"""

from __future__ import annotations

import os
from functools import lru_cache

import numpy as np

VOCABULARY = "byte_bpe_50k.json"
END_ID = 0
GENERATION = 600_000
#: White space other than the space and the line feed.
OTHER_SPACE = "\t\r\x0b\x0c\x1c\x1d\x1e\x1f\x85\xa0\u1680\u2000\u2001\u2002\u2003\u2004\u2005\u2006\u2007\u2008\u2009\u200a\u2028\u2029\u202f\u205f\u3000"
ASCII_SPACE = OTHER_SPACE[:8]


def single_gaps(text: str) -> bool:
    """Whether only single spaces and line feeds separate words, and none stands at an end."""
    if text[0] in " \n" or text[-1] in " \n" or "  " in text or "\n\n" in text or " \n" in text or "\n " in text:
        return False
    return not any(map(text.__contains__, ASCII_SPACE if text.isascii() else OTHER_SPACE))


class _Memory(dict):
    """Ids of words; what is looked up in vain is noted in ``missed``."""

    missed: list[str]

    def __missing__(self, word: str) -> None:
        self.missed.append(word)


def vocabulary_path(name: str = VOCABULARY) -> str:
    from trifold import _tokenizer_assets

    return _tokenizer_assets.path(name)


class WordEncoder:
    """``encode(texts)`` gives for each text the little-endian unsigned ids.

    ``width`` is 2 where every id fits in 16 bits, else 4 bytes an id.
    """

    def __init__(self, path: str, generation: int = GENERATION):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        if hasattr(self.tokenizer.model, "_resize_cache"):
            self.tokenizer.model._resize_cache(0)  # this class remembers more words
        added = self.tokenizer.get_added_tokens_decoder()
        size = 1 + max(self.tokenizer.get_vocab(with_added_tokens=True).values())
        self.width = 2 if size <= 1 << 16 else 4
        self.dtype = np.dtype(f"<u{self.width}")
        # each character of a byte-level token stands for one byte
        self.token_bytes = np.zeros(size, dtype=np.int64)
        for token, i in self.tokenizer.get_vocab(with_added_tokens=True).items():
            self.token_bytes[i] = len(added[i].content.encode()) if i in added else len(token)
        self.generation, self.young, self.old = generation, _Memory(), _Memory()

    def _whole(self, texts: list[str]) -> list[bytes]:
        found = self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)
        return [np.array(x.ids, dtype=self.dtype).tobytes() for x in found]

    def _learn(self, words: list[str], first: bool) -> dict[str, bytes]:
        """Ids of words that have no white space at either end (but a leading line feed)."""
        got: dict[str, bytes] = {}
        if first:
            return dict(zip(words, self._whole(words), strict=True))
        for at in range(0, len(words), 512):
            part = words[at : at + 512]
            joined = "".join([w if w[0] == "\n" else " " + w for w in part])
            ids = np.array(self.tokenizer.encode_batch_fast([joined], add_special_tokens=False)[0].ids, dtype=self.dtype)
            ends = np.cumsum(self.token_bytes[ids])
            cuts = np.cumsum([len(w) + (w[0] != "\n") for w in part] if joined.isascii() else [len(w.encode()) + (w[0] != "\n") for w in part])
            stops = np.searchsorted(ends, cuts)
            if ends[-1] == cuts[-1] and (ends[stops] == cuts).all():
                raw = ids.tobytes()
                stops = ((stops + 1) * self.width).tolist()
                got.update(zip(part, [raw[i:j] for i, j in zip([0, *stops], stops, strict=False)], strict=True))
            else:
                got.update(zip(part, self._whole([w if w[0] == "\n" else " " + w for w in part]), strict=True))
        return got

    def encode(self, texts: list[str | None]) -> list[bytes]:
        out: list[bytes] = [b""] * len(texts)
        split: list[tuple[int, str, list[bytes | None], list[str]]] = []
        whole: list[int] = []
        memory = self.young
        if len(memory) > self.generation:
            self.old, self.young = memory, _Memory()
            memory = self.young
        unseen: dict[str, bytes | None] = {}
        for n, text in enumerate(texts):
            if not text:
                continue
            if not single_gaps(text):
                whole.append(n)
                continue
            words = text.replace("\n", " \n").split(" ")
            head = words.pop(0)
            memory.missed = missed = []
            split.append((n, head, list(map(memory.__getitem__, words)), missed))
            unseen.update(dict.fromkeys(missed))
        old = self.old
        for w in unseen:
            unseen[w] = old.get(w)
        unseen.update(self._learn([w for w, ids in unseen.items() if ids is None], False))
        memory.update(unseen)
        heads = self._learn(list({h for _, h, _, _ in split}), True)
        for n, head, ids, missed in split:
            at = -1
            for w in missed:
                at = ids.index(None, at + 1)
                ids[at] = unseen[w]
            out[n] = heads[head] + b"".join(ids)
        for n, ids in zip(whole, self._whole([texts[n] for n in whole]), strict=True):
            out[n] = ids
        return out


@lru_cache(maxsize=2)
def encoder(path: str) -> WordEncoder:
    """One encoder a worker process and vocabulary, so that its memory lasts over tasks."""
    return WordEncoder(path)
