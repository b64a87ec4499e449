"""Encoding whole texts by a public tokenizer, quickly.

The tokenizers library gives all ids. As the vocabularies split a text into words first and encode each word by itself,
a text may be cut at blanks where the split is the same on both sides, and what a word encodes to is kept for the next
time. New words of a group of texts are encoded together, as one text, whose ids are dealt back to the words by the
tokens' lengths; where lengths don't meet the words' ends (a normalizer changed them) each word is encoded by itself.
Texts with runs of blanks or a special token's string go to the library whole. Kept words are bounded.
"""

from __future__ import annotations

import os
import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np

#: Words whose ids one Python worker keeps; when full, it begins anew.
KEPT = 800_000
#: New words encoded as one text.
TOGETHER = 2000

#: Latin letters and then signs, if any; without the apostrophe, which may begin a contraction.
_LETTERS_SIGNS = re.compile(r"( ?[A-Za-zÀ-ÖØ-öø-ÿ]+)([!-&(-/:-@\[-`{-~]*)")
_RUNS = re.compile(r"\s\s")
#: White space other than blanks and line ends, by Python's and the vocabularies' rules together.
_ODD_SPACE = [chr(c) for c in (0x0, 0x9, 0xB, 0xC, 0xD, *range(0x1C, 0x20), 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000)]
_EVEN_RUNS = ("  ", " \n", "\n ", "\n\n")


def _byte_of_char() -> dict[str, int]:
    """Byte-level vocabularies write bytes as characters: printable ones as themselves, others from U+0100 on."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(own)]
    return {chr(b): b for b in own} | {chr(256 + i): b for i, b in enumerate(rest)}


class Encoder:
    """``many(texts)``: little-endian unsigned 32-bit ids of each whole text, as bytes."""

    def __init__(self, file: str) -> None:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(file)
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        # Does the vocabulary tell " word" from "word"? If not, it drops blanks.
        self.keeps_blanks = self.tokenizer.encode(" a", add_special_tokens=False).ids != self.tokenizer.encode("a", add_special_tokens=False).ids
        self.words: dict[str, bytes] = {}
        #: The model alone, for words that are one word to the vocabulary, written in its alphabet.
        self.model_only = Tokenizer(self.tokenizer.model)
        chars_of = {b: c for c, b in _byte_of_char().items()}
        self.alphabet = str.maketrans({chr(b): c for b, c in chars_of.items() if chr(b) != "\n"})
        vocabulary = self.tokenizer.get_vocab()
        chars = _byte_of_char()
        #: Bytes of text that each token stands for.
        self.width = np.zeros(max(vocabulary.values()) + 1, np.int64)
        for token, i in vocabulary.items():
            plain = token.removesuffix("</w>") if not self.keeps_blanks else token
            self.width[i] = sum(c in chars for c in plain)

    def library(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def _pieces(self, text: str) -> list[str] | None:
        for s in self.special:
            if s in text:
                return None
        if not self.keeps_blanks:
            return text.replace("\n", " ").split(" ")
        if any(r in text for r in _EVEN_RUNS) or (any(c in text for c in _ODD_SPACE) and (_RUNS.search(text) or "\x00" in text)):
            return None
        # Single blanks only: each begins the next word, and a line's end is a word of its own.
        return text.replace(" ", "\x00 ").replace("\n", "\x00\n\x00").split("\x00")

    def _together(self, words: list[str]) -> list[bytes]:
        """Ids of each of ``words``; all but the first begin with a blank where the vocabulary keeps blanks."""
        text = ("" if self.keeps_blanks else " ").join(words)
        # The batch call leaves out offsets, which aren't needed.
        ids = np.array(self.tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids, "<u4")
        ends = np.cumsum(np.fromiter((len(w.encode()) for w in words), np.int64, len(words)))
        return self._dealt(ids, ends) or [self.library(w) for w in words]

    def _learn(self, words: list[str]) -> dict[str, bytes]:
        """Ids of new words. A word with signs at its end is two by the vocabularies' own split; the first is often known."""
        kept, found, cut, single, other = self.words, {}, [], [], []
        for w in words:
            m = _LETTERS_SIGNS.fullmatch(w)
            if m is None:
                other.append(w)
            elif m.end(1) == len(w):
                single.append(w)
            else:
                cut.append((w, m.group(1), m.group(2)))
        stems = list({a for _, a, _ in cut if a not in kept}.difference(single))
        signs = list({b for _, _, b in cut if b not in kept}.difference(other))
        found = self._encode([*other, *signs])
        for at in range(0, len(single), TOGETHER):
            found.update(self._by_model(single[at : at + TOGETHER]))
        for at in range(0, len(stems), TOGETHER):
            found.update(self._by_model(stems[at : at + TOGETHER]))
        for w, a, b in cut:
            found[w] = (found.get(a) or kept[a]) + (found.get(b) or kept[b])
        return found

    def _by_model(self, words: list[str]) -> zip:
        """Latin words, each one word to the vocabulary, straight to its model."""
        text = "\n".join(words)
        if not self.keeps_blanks:
            text = text.lower()
        written = text.encode().decode("latin-1").translate(self.alphabet).split("\n")
        ids = np.array(self.model_only.encode_batch_fast([written], is_pretokenized=True, add_special_tokens=False)[0].ids, "<u4")
        return zip(words, self._dealt(ids, np.cumsum(np.fromiter(map(len, written), np.int64, len(written)))) or map(self.library, words))

    def _dealt(self, ids: np.ndarray, ends: np.ndarray) -> list[bytes] | None:
        """Ids to the words that end at ``ends`` bytes; None if tokens don't meet the ends."""
        at = np.cumsum(self.width[ids])
        last = np.searchsorted(at, ends)
        if not len(ids) or at[-1] != ends[-1] or (at[last] != ends).any():
            return None
        stops, data = (4 * (last + 1)).tolist(), ids.tobytes()
        return [data[a:b] for a, b in zip([0, *stops[:-1]], stops)]

    def _encode(self, words: list[str]) -> dict[str, bytes]:
        joins = [w for w in words if w[:1] == " " and len(w) > 1] if self.keeps_blanks else [w for w in words if w]
        own = list(set(words).difference(joins))
        found = {w: np.array(e.ids, "<u4").tobytes() for w, e in zip(own, self.tokenizer.encode_batch_fast(own, add_special_tokens=False))}
        for at in range(0, len(joins), TOGETHER):
            part = joins[at : at + TOGETHER]
            found.update(zip(part, self._together(part)))
        return found

    def many(self, texts: list[str]) -> list[bytes]:
        pieces = [self._pieces(t) for t in texts]
        distinct: set[str] = set()
        for p in pieces:
            if p:
                distinct.update(p)
        kept = self.words
        # A small table for this group: most words occur many times in it, and it is asked far faster than the large one.
        order = list(distinct)
        here: dict[str, bytes | None] = dict(zip(order, map(kept.get, order)))
        new = [w for w, ids in here.items() if ids is None]
        if new:
            if len(kept) + len(new) > KEPT:
                kept.clear()
                new = order
            found = self._learn(new)
            here.update(found)
            kept.update(found)
        ids = here.__getitem__
        return [self.library(t) if p is None else b"".join(map(ids, p)) for t, p in zip(texts, pieces)]


def groups(texts: list[str], most: int = 256, characters: int = 1_000_000) -> Iterator[tuple[int, list[str]]]:
    """Cuts a batch into groups for ``many``, bounded in number and in size: (place of the first, texts)."""
    at, held = 0, 0
    for i, t in enumerate(texts):
        if i > at and (i - at >= most or held + len(t) > characters):
            yield at, texts[at:i]
            at, held = i, 0
        held += len(t)
    if at < len(texts):
        yield at, texts[at:]


@lru_cache(maxsize=4)
def encoder(file: str) -> Encoder:
    """One for each worker process, kept between tasks."""
    return Encoder(file)


def public_file(name: str) -> str:
    """Where this machine keeps the public vocabulary ``name``; called where the texts are encoded."""
    from semisort_engine import _tokenizer_assets

    return _tokenizer_assets.path(name)
