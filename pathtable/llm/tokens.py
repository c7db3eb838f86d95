"""Byte-pair ids of texts with a bounded cache of stretches between blanks.

The vocabulary's splitter never joins what stands on two sides of a single blank: a blank opens the piece after it, and
a line feed between two visible characters is a piece of its own. So a text of that plain shape is cut at its blanks and
line feeds, each stretch is encoded once, and the ids of a text are joined from the cache. Other texts are encoded whole, and so are texts with one of the vocabulary's special
strings, which have ids of their own as in a plain call of the tokenizer.
"""

from __future__ import annotations


import json
from array import array

import numpy as np

#: Entries of a worker's cache; beyond them it starts anew.
CACHE = 500_000


#: The byte-level splitter of such vocabularies (a fixed value).
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def ranked(path: str):
    """A byte-level vocabulary file as merge ranks: ids are in order of merging. None if the file is of another kind."""
    import tiktoken

    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    if (spec.get("pre_tokenizer") or {}).get("type") != "ByteLevel" or spec.get("normalizer") or spec["model"].get("type") != "BPE":
        return None
    # bytes that print stand for themselves, the others for the characters from 256 on
    shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
    rest = [b for b in range(256) if b not in set(shown)]
    of = {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(rest)}
    special = {t["content"] for t in spec.get("added_tokens", ())}
    ranks = {bytes(of[c] for c in token): i for token, i in spec["model"]["vocab"].items() if token not in special}
    return tiktoken.Encoding("ranked", pat_str=SPLIT, mergeable_ranks=ranks, special_tokens={})


def vocabulary(path: str | None = None) -> str:
    if path is None:
        from pathtable import _tokenizer_assets

        path = _tokenizer_assets.path("byte_bpe_50k.json")
    return path


class Encoder:
    """Ids as little-endian unsigned 32-bit bytes."""

    _made: dict[str, Encoder] = {}

    def __init__(self, path: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.specials = tuple(t.content for t in self.tokenizer.get_added_tokens_decoder().values() if t.content)
        self.cache: dict[str, bytes] = {}
        self.odd_keys: set[str] = set()
        self.feed = self.tokenizer.encode("\n", add_special_tokens=False).ids
        self.ranked = ranked(path)

    @classmethod
    def of(cls, path: str | None = None) -> Encoder:
        path = vocabulary(path)
        if path not in cls._made:
            cls._made[path] = cls(path)
        return cls._made[path]

    def whole(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, "<u4").tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def stretches(self, plain: list[str]) -> list[bytes]:
        """The ids of stretches that hold no blank but one that may lead, by the same vocabulary held as merge ranks.
        None of them holds a special string, but one may be such a string."""
        if self.ranked is None:
            return self.whole(plain)
        one = self.ranked.encode_ordinary
        special = {s: self.tokenizer.token_to_id(s) for s in self.specials}
        return [array("I", [special[x]] if x in special else one(x)).tobytes() for x in plain]

    def encode(self, texts: list[str]) -> list[bytes]:
        """The ids of each text. A key is a stretch after a blank; \\x01 stands for a line feed before it, \\x02 for the text's start."""
        keys: list[list[str] | None] = []
        for t in texts:
            if "\x01" in t or "\x02" in t or any(s in t for s in self.specials):
                keys.append(None)
                continue
            k = t.replace("\n", " \x01").split(" ")
            k[0] = "\x02" + k[0]
            keys.append(None if "" in k else k)
        cache, odd_keys = self.cache, self.odd_keys
        missing = list(set().union(*(k for k in keys if k is not None)).difference(cache))
        if len(cache) + len(missing) > CACHE:
            cache = self.cache = {}
            self.odd_keys.clear()
            missing = list(set().union(*(k for k in keys if k is not None)))
        plain = []
        for k in missing:
            body = k[1:] if k[0] in "\x01\x02" else k
            # a stretch with a blank of another kind, or a line feed before a line feed, makes its text go the whole way
            if (body and body.split() != [body]) or k == "\x01":
                cache[k] = b""
                odd_keys.add(k)
            else:
                plain.append((k, body if k[0] in "\x01\x02" else " " + body))
        lead = np.array(self.feed, "<u4").tobytes()
        for (k, _), ids in zip(plain, self.stretches([p[1] for p in plain]), strict=True):
            cache[k] = lead + ids if k[0] == "\x01" else ids
        out: list[bytes | None] = []
        for k in keys:
            out.append(None if k is None or not odd_keys.isdisjoint(k) else b"".join(map(cache.__getitem__, k)))
        odd = [i for i, b in enumerate(out) if b is None]
        for i, ids in zip(odd, self.whole([texts[i] for i in odd]), strict=True):
            out[i] = ids
        return out


