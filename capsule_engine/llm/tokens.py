"""Encoding of whole texts with the tokenizers library, word by word with a bounded cache.

A vocabulary that drops white space and marks the ends of words has no piece that spans it, so the ids of a text are the
ids of its white-space separated words in order; each distinct word is encoded once per batch and the frequent ones once
per Python worker. Any other vocabulary is told by its file when it is loaded, and whole texts are encoded.
"""

from __future__ import annotations

import json
import os
import re

import numpy as np

#: str.split() also splits at these; the tokenizer doesn't take them for white space.
_SEPARATORS = ("\x1c", "\x1d", "\x1e", "\x1f")
CACHE_WORDS = 500_000
#: Runs of letters that neither composition nor lower-casing changes in length or turns into anything else.
_PLAIN = re.compile("[A-Za-zÀ-ÖØ-öø-ÿ]+")
_JOINED = 256


class _Kept(dict):
    """The worker's words. One that isn't there gets an empty buffer, to be filled once the block's new words are encoded."""

    def __init__(self):
        self.new: dict[str, bytearray] = {}

    def __missing__(self, word: str) -> bytearray:
        held = self.new.get(word)
        if held is None:
            held = self.new[word] = bytearray()
        return held


def default_tokenizer() -> str:
    from capsule_engine import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def by_words(tokenizer) -> bool:
    """Whether texts may be encoded word by word: lower-cased pieces with a mark at word ends, white space dropped first."""
    told = json.loads(tokenizer.to_str())
    model, pre, normal = told["model"], told.get("pre_tokenizer") or {}, told.get("normalizer") or {}
    first = (pre.get("pretokenizers") or [pre])[0]
    steps = [x["type"] for x in normal.get("normalizers") or [normal] if x]
    if model.get("type") != "BPE" or model.get("end_of_word_suffix") != "</w>" or steps != ["NFC", "Replace", "Lowercase"] or any(a["normalized"] for a in told["added_tokens"]):
        return False
    if (first.get("type"), first.get("behavior"), first.get("invert")) != ("Split", "Removed", True):
        return False
    probes = ["a b", "Don't  stop,now", " x\n12 3.5\t", "naïve É ß-x", "日本 語"]
    encode = lambda x: tokenizer.encode(x, add_special_tokens=False).ids
    return all(encode(p) == [i for w in p.split() for i in encode(w)] for p in probes)


class WordEncoder:
    """ids(text) gives the ids as little-endian unsigned 32-bit bytes."""

    _instances: dict[str, "WordEncoder"] = {}

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.whole = not by_words(self.tokenizer)
        self.kept = _Kept()
        self.once: set[int] = set()  # hashes of words that were new once
        self.ends: "np.ndarray | None" = None
        self.stops = {} if self.whole else dict(zip(".,", self._encode([".", ","])))

    @classmethod
    def of(cls, path: str) -> "WordEncoder":
        if path not in cls._instances:
            cls._instances[path] = cls(path)
        return cls._instances[path]

    def _encode(self, words: list[str]) -> list[bytes]:
        return [np.array(e.ids, dtype="<u4").tobytes() for e in self.tokenizer.encode_batch_fast(words, add_special_tokens=False)]

    def _encode_plain(self, words: list[str]) -> list[bytes]:
        """Words of plain letters, many in one text: each ends with the only id of its own whose piece ends a word."""
        if self.ends is None:
            vocab = self.tokenizer.get_vocab(with_added_tokens=True)
            self.ends = np.zeros(max(vocab.values()) + 1, bool)
            self.ends[[i for piece, i in vocab.items() if piece.endswith("</w>")]] = True
        out: list[bytes] = []
        chunks = [words[i : i + _JOINED] for i in range(0, len(words), _JOINED)]
        for chunk, e in zip(chunks, self.tokenizer.encode_batch_fast([" ".join(c) for c in chunks], add_special_tokens=False)):
            ids = np.array(e.ids, dtype="<u4")
            stops = np.flatnonzero(self.ends[ids]) + 1
            if stops.size != len(chunk) or (ids.size and stops[-1] != ids.size):
                out += self._encode(chunk)
                continue
            raw, at = ids.tobytes(), 0
            for stop in (stops * 4).tolist():
                out.append(raw[at:stop])
                at = stop
        return out

    def _learn(self, new: dict[str, bytearray]) -> None:
        """Fills the buffers of new words. A word of plain letters is encoded in lower case, and without its last . or ,"""
        kept = self.kept
        held = kept.get  # doesn't ask for buffers
        ends = self.stops
        waiting: dict[str, list] = {}  # buffers and tails by stem, in turn
        odd: dict[str, bytearray] = {}
        for w, buffer in new.items():
            tail = ends.get(w[-1])
            stem = w if tail is None else w[:-1]
            if not (stem.isalpha() and (stem.isascii() or _PLAIN.fullmatch(stem))):
                odd[w] = buffer
                continue
            stem = stem.lower()
            if ids := held(stem):
                buffer += ids
                if tail is not None:
                    buffer += tail
            elif stem in waiting:
                waiting[stem] += (buffer, tail)
            else:
                waiting[stem] = [buffer, tail]
        for ids, (buffer, tail, *more) in zip(self._encode_plain(list(waiting)), waiting.values()):
            buffer += ids
            if tail is not None:
                buffer += tail
            for buffer, tail in zip(more[::2], more[1::2]):
                buffer += ids
                if tail is not None:
                    buffer += tail
        for ids, buffer in zip(self._encode(list(odd)), odd.values()):
            buffer += ids
        # most new words never come again: while there is much room all are kept, later those that come a second time
        if len(kept) + len(new) <= CACHE_WORDS // 2:
            kept.update((w, bytes(x)) for w, x in new.items())
            return
        marks = {hash(w): w for w in new}
        again = marks.keys() & self.once
        if len(kept) + len(again) <= CACHE_WORDS:
            kept.update((w, bytes(new[w])) for w in map(marks.__getitem__, again))
        if len(self.once) > CACHE_WORDS:
            self.once.clear()
        self.once.update(marks.keys() - again)

    def encode_all(self, texts: list[str]) -> list[bytes]:
        if self.whole:
            return self._encode(texts)
        known = self.kept
        known.new = {}
        get = known.__getitem__
        parts = [None if any(c in t for c in _SEPARATORS) else list(map(get, t.split())) for t in texts]
        if known.new:
            self._learn(known.new)
        return [self._encode([text])[0] if words is None else b"".join(words) for text, words in zip(texts, parts)]


def encoded_batches(batches, path: str, chars: int = 3_000_000):
    """(ids of rows, encoded texts) for Arrow batches of (doc_id, text), in blocks of about so many characters."""
    encoder = WordEncoder.of(path)
    for batch in batches:
        ids, block, size = [], [], 0
        for at in range(0, batch.num_rows, 64):
            part = batch.slice(at, 64)
            for i, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist()):
                ids.append(i)
                block.append(text or "")
                size += len(block[-1])
                if size >= chars:
                    yield ids, encoder.encode_all(block)
                    ids, block, size = [], [], 0
        if ids:
            yield ids, encoder.encode_all(block)
