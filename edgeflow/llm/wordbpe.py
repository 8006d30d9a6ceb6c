"""Token ids of whole texts by the public lower-casing word vocabulary, with a bounded cache of words.

White space separates words for this model, so a text's ids are those of its
words in turn, which are looked up by a 64-bit hash. The cache stays from task to task of a worker, as each task alone
would meet hundreds of thousands of words anew. New words go through the same merges in a faster encoder: its
merge order is that of the ids, and an end-of-word mark (a zero byte, which no
plain text holds) takes the place of the vocabulary's suffix. Texts outside
plain Latin characters, or with the vocabulary's special strings, go to the
tokenizer itself.
"""

from __future__ import annotations

import json
import os
import re

import numpy as np
from edgeflow import _tokenizer_assets
import regex

from .words import word_bounds, word_hashes

#: Words kept by the cache, in some 21 bytes each; it starts anew beyond.
CACHE_WORDS = 2_000_000
#: Words hashed at once, which bounds the memory of a batch.
HASH_WORDS = 50_000
#: Characters that normalisation leaves alone but for lower case, and that hold no other kind of white space.
PLAIN = re.compile(r"[\t\n\r -~¡-ɏ‐-…€]*").fullmatch
SPECIAL = ("<|startoftext|>", "<|endoftext|>")
#: Fixed: how the vocabulary splits words, its suffix, and the marks put in its place.
PARTS = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
SUFFIX, END, APART = "</w>", "\0", "\1"


#: The kind of each character of the first plane: letter, digit (a part of its own), or another.
KINDS = np.full(1 << 16, 2, np.uint8)
for _kind, _what in ((0, r"\p{L}"), (1, r"\p{N}")):
    KINDS[[ord(c) for c in regex.findall(_what, "".join(map(chr, [*range(0xD800), *range(0xE000, 1 << 16)])))]] = _kind


def marked(words: str) -> str:
    """Words without apostrophes, a space between them, split as PARTS splits them: END after each part, APART for spaces."""
    codes = np.frombuffer(words.encode("utf-32-le"), "<u4")
    kind, space = KINDS[codes], codes == 32
    ends = ~space  # the last character of its part
    ends[:-1] &= (kind[1:] != kind[:-1]) | (kind[1:] == 1) | space[1:]
    out = np.zeros(len(codes) + np.count_nonzero(ends), "<u4")  # END is nought
    out[np.arange(len(codes)) + np.cumsum(ends) - ends] = np.where(space, ord(APART), codes)
    return out.tobytes().decode("utf-32-le")


def _byte_letters() -> dict[str, int]:
    """The letters that byte-level vocabularies write for bytes: printable ones for themselves, the others from 256 on."""
    kept = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = [b for b in range(256) if b not in set(kept)]
    return {chr(b): b for b in kept} | {chr(256 + i): b for i, b in enumerate(others)}


class WordBpe:
    def __init__(self, path: str | None = None):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        import tiktoken
        from tokenizers import Tokenizer

        path = path or _tokenizer_assets.path("word_bpe_49k.json")
        self.model = Tokenizer.from_file(path)
        letters = _byte_letters()
        with open(path) as f:
            vocabulary = json.load(f)["model"]["vocab"]
        ranks = {}
        for token, rank in vocabulary.items():
            if token not in SPECIAL:
                ended = token.endswith(SUFFIX) and token != SUFFIX
                ranks[bytes(letters[c] for c in (token[: -len(SUFFIX)] if ended else token)) + END.encode() * ended] = rank
        self.fast = tiktoken.Encoding("words", pat_str=r"[^\x00\x01]+\x00|\x01", mergeable_ranks=ranks, special_tokens={})
        self.apart = ranks[APART.encode()]
        self.forget()

    def forget(self) -> None:
        """Empties the cache: sorted word hashes, and where each word's ids lie in the pool."""
        self.keys, self.at, self.size, self.pool = np.zeros(0, np.uint64), np.zeros(0, np.int32), np.zeros(0, np.int32), np.zeros(0, np.uint16)

    def _learn(self, place: np.ndarray, keys: np.ndarray, words: list[bytes]) -> None:
        """Puts new words, by their hashes, which go before the known ones at `place`."""
        held_apart = np.array([b"'" in w for w in words])  # their parts may be more than runs of a kind
        order = np.argsort(held_apart, kind="stable")
        own, plain = [words[i] for i in order.tolist()], len(words) - int(np.count_nonzero(held_apart))
        texts = [marked(b" ".join(own[:plain]).decode())] if plain else []
        if plain < len(own):
            texts.append(PARTS.sub(r"\g<0>" + END, b" ".join(own[plain:]).decode()).replace(" ", APART))
        ids = self.fast.encode_to_numpy(APART.join(texts)).astype(np.uint16)
        cuts = np.append(np.flatnonzero(ids == self.apart), len(ids))
        at, size = np.empty((2, len(words)), np.int32)
        at[order] = begin = np.concatenate(([0], cuts[:-1] + 1))
        size[order] = cuts - begin
        new = place + np.arange(len(place))
        old = np.ones(len(self.keys) + len(keys), bool)
        old[new] = False
        for name, more in (("keys", keys), ("at", at + np.int32(len(self.pool))), ("size", size)):
            merged = np.empty(len(old), more.dtype)
            merged[old], merged[new] = getattr(self, name), more
            setattr(self, name, merged)
        self.pool = np.concatenate((self.pool, ids))

    def encode(self, texts: list[str]) -> list[bytes]:
        """Each text's ids as little-endian unsigned 16-bit numbers."""
        plain = [bool(PLAIN(t)) and not any(s in t for s in SPECIAL) for t in texts]
        lowered = [t.lower().encode() if p else b"" for t, p in zip(texts, plain)]
        data = np.frombuffer(b"".join(lowered), np.uint8)
        offsets = np.concatenate(([0], np.cumsum([len(x) for x in lowered], dtype=np.int64)))
        starts, ends, words_at = word_bounds(data, offsets)
        runs = [slice(i, i + HASH_WORDS) for i in range(0, len(starts), HASH_WORDS)]
        hashes = np.concatenate([np.zeros(0, np.uint64), *(word_hashes(data, starts[r], ends[r]) for r in runs)])
        keys, number = np.unique(hashes, return_inverse=True)
        place = np.searchsorted(self.keys, keys)
        known = self.keys[np.minimum(place, len(self.keys) - 1)] == keys if len(self.keys) else np.zeros(len(keys), bool)
        if len(self.keys) + len(keys) - np.count_nonzero(known) > CACHE_WORDS and len(self.keys):
            self.forget()
            place, known = np.zeros(len(keys), np.int64), np.zeros(len(keys), bool)
        if not known.all():
            seen = np.empty(len(keys), np.int64)
            seen[number] = np.arange(len(number))
            raw, where = data.tobytes(), seen[~known]
            self._learn(place[~known], keys[~known], [raw[a:b] for a, b in zip(starts[where].tolist(), ends[where].tolist())])
            place = np.searchsorted(self.keys, keys)
        size = self.size[place][number]
        done = np.cumsum(size)
        total = int(done[-1]) if len(done) else 0
        ids = self.pool[np.repeat(self.at[place][number] - (done - size), size) + np.arange(total)].astype("<u2", copy=False)
        cut = np.concatenate(([0], done))[words_at].tolist()
        out = [ids[a:b].tobytes() for a, b in zip(cut, cut[1:])]
        for i, p in enumerate(plain):
            if not p:
                out[i] = np.array(self.model.encode(texts[i], add_special_tokens=False).ids, "<u2").tobytes()
        return out


_models: dict = {}


def word_bpe(path: str | None = None) -> WordBpe:
    if path not in _models:
        _models[path] = WordBpe(path)
    return _models[path]
