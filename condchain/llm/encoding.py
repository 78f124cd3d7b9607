"""Token ids of texts by the tokenizers library, with one look-up per distinct word.

Both public vocabularies split a text at white space before anything else, so a text's ids
are those of its words (each with the one space before it) one after another. The library
encodes each distinct word once and the texts are put together from that. Of a vocabulary that
drops white space and case, words that differ in these only are one. A
text that holds an added token's string goes through the library whole.
"""

from __future__ import annotations

import json
import os
import re
import sys
from array import array

import numpy as np

#: The characters that Unicode counts as white space.
SPACE = "\t-\r \x85\xa0  -     　"
WORDS = re.compile(f" ?[^{SPACE}]+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+")
#: Of a vocabulary that drops white space and case.
BARE = re.compile(f"[^{SPACE}]+")
SEPARATORS = "\x1c\x1d\x1e\x1f"  # white space to Python, but not to Unicode
MARKS = re.compile("[\u0300-\u036f]")  # may become one character with a letter before them, which differs by its case


def drops_space_and_case(tokenizer: str) -> bool:
    """Whether a tokenizer, given as its JSON, leaves out white space wherever it stands and lower-cases all texts after composing them."""
    made = json.loads(tokenizer)
    normal = [(n["type"], n.get("pattern", {}).get("Regex"), n.get("content")) for n in (made["normalizer"] or {}).get("normalizers", [])]
    if normal != [("NFC", None, None), ("Replace", r"\s+", " "), ("Lowercase", None, None)]:
        return False
    first = next(iter((made["pre_tokenizer"] or {}).get("pretokenizers", [])), {})
    return first.get("behavior") == "Removed" and first.get("invert") is True and first["pattern"].get("Regex") == r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"


def bare_words(text: str) -> list[str]:
    """The words of a text without white space, with A-Z lower-cased unless that could change what a letter is composed to."""
    if text.isascii():
        text = text.lower()
    elif not MARKS.search(text):
        text = text.encode().lower().decode()  # of bytes, only A-Z
    return BARE.findall(text) if any(c in text for c in SEPARATORS) else text.split()


def vocabulary(name: str) -> str:
    """The path of a public tokenizer's file on this machine."""
    from condchain import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Encoder:
    def __init__(self, path: str, end_id: int | None = 2, most_words: int = 400_000):
        """``most_words``: so many words are remembered, by all tasks that run in this process one after another; others are encoded again.

        Half of them are words that were met in two batches or more and stay, the rest are the latest: most words occur only once.
        """
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.added_starts = re.compile("|".join(sorted({re.escape(t[:2]) for t in self.added})) or r"(?!)", re.IGNORECASE)
        self.dtype = np.dtype("<u2" if self.tokenizer.get_vocab_size() <= 1 << 16 else "<u4")
        self.end = np.array([] if end_id is None else [end_id], self.dtype).tobytes()
        self.marks = [(m, ids[0]) for m in ("\n", " | ") if len(ids := self.tokenizer.encode(m, add_special_tokens=False).ids) == 1][:1]
        self.most_words = most_words
        self.bare = drops_space_and_case(self.tokenizer.to_str())
        self.known, self.latest = sys.__dict__.setdefault("_condchain_words", {}).setdefault(path, ({}, {}))

    def _library(self, texts: list[str]) -> list[bytes]:
        kind = "H" if self.dtype.itemsize == 2 else "I"  # native order, which is little-endian wherever Spark runs
        return [array(kind, e.ids).tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]  # ids without places, which nobody reads

    def _words(self, words: list[str], at_once: int = 100) -> list[bytes]:
        """As ``_library``, for words: many stand in one text, between marks whose id no word can have.

        Words that hold the mark, are white space, or whose marks can't be told apart go to the library one by one.
        """
        if not self.marks:
            return self._library(words)
        (mark, mark_id), size = self.marks[0], self.dtype.itemsize
        sign = mark.strip() or mark
        plain = [w for w in words if sign not in w and not w.isspace()]
        found = {}
        texts = [plain[k:k + at_once] for k in range(0, len(plain), at_once)]
        for some, data in zip(texts, self._library([mark.join(t) + mark for t in texts])):
            ends = np.flatnonzero(np.frombuffer(data, self.dtype) == mark_id)
            if len(ends) == len(some):
                edges = (ends * size).tolist()
                found.update(zip(some, map(data.__getitem__, map(slice, [0, *(e + size for e in edges[:-1])], edges))))
        rest = [w for w in words if w not in found]
        if rest:
            found.update(zip(rest, self._library(rest)))
        return list(map(found.__getitem__, words))

    def _has_added(self, text: str) -> bool:
        """Whether a text holds an added token's string, or would if it were lower-cased."""
        if any(t in text for t in self.added):
            return True
        return self.bare and self.added_starts.search(text) is not None and any(t in text.lower() for t in self.added)

    def __call__(self, texts, most_chars: int = 1 << 20):
        """For each text (null: empty) its ids and the end id, as an array of ``dtype``.

        New words of some texts go to the library in one call, since each call costs far more than a word.
        """
        some, size = [], 0
        for text in texts:
            some.append(text or "")
            size += len(some[-1])
            if size > most_chars:
                yield from self._some(some)
                some, size = [], 0
        yield from self._some(some)

    def _some(self, texts: list[str]):
        words = [None if self._has_added(text) else bare_words(text) if self.bare else WORDS.findall(text) for text in texts]
        new = set()
        for w in words:
            new.update(w or ())
        known, latest = self.known, self.latest
        new = new.difference(known)
        again = latest.keys() & new
        known.update((w, latest[w]) for w in again)
        new = list(new - again)
        if new:
            known.update(zip(new, self._words(new)))
        for text, w in zip(texts, words):
            data = self._library([text])[0] if w is None else b"".join(map(known.__getitem__, w))
            yield np.frombuffer(data + self.end, self.dtype)
        half = self.most_words // 2
        if len(latest) + len(new) > half:
            latest.clear()
        for w in new:
            latest[w] = known.pop(w)
        if len(known) > half:
            for w in again:
                latest[w] = known.pop(w)
        else:
            for w in again:
                latest.pop(w, None)
