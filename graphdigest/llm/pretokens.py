"""Byte-level pre-tokenisation exactly as the compiled tokenizer libraries split.

The ``regex`` module may know letters and digits of a newer Unicode than those libraries. Such characters are found
once in a process, by asking the tokenizers library about the few that Python's own tables don't know; texts that
hold one are split by a pattern without them, all others by the plain pattern.
"""

from __future__ import annotations

import functools
import unicodedata

from graphdigest import _tokenizer_assets
import regex
from tokenizers import pre_tokenizers


@functools.cache
def _newer() -> str:
    split = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=True).pre_tokenize_str
    every = "".join(chr(c) for c in range(0x80, 0x110000) if not 0xD800 <= c < 0xE000)
    return "".join(c for c in regex.findall(r"[\p{L}\p{N}]", every) if unicodedata.category(c) == "Cn" and len(split("!" + c)) == 1)


def _ranges(chars: str) -> str:
    out, first, last = [], None, None
    for c in map(ord, chars):
        if last is not None and c == last + 1:
            last = c
        else:
            if first is not None:
                out.append((first, last))
            first = last = c
    if first is not None:
        out.append((first, last))
    return "".join(rf"\U{a:08X}-\U{b:08X}" for a, b in out)


@functools.cache
def _splitters(pattern: str):
    plain, newer = regex.compile(pattern), _newer()
    if not newer:
        return plain.findall, lambda text: None, plain.findall
    span = _ranges(newer)
    strict = pattern.replace(r"[^\s\p{L}\p{N}]", rf"(?:[^\s\p{{L}}\p{{N}}]|[{span}])").replace(r" ?\p{L}+", rf" ?(?:(?![{span}])\p{{L}})+").replace(r" ?\p{N}+", rf" ?(?:(?![{span}])\p{{N}})+")
    return plain.findall, regex.compile(f"[{span}]").search, regex.compile(strict).findall


def splitter(pattern: str = _tokenizer_assets.PATTERN):
    """A function from a text to its pre-tokens."""
    plain, odd, strict = _splitters(pattern)
    return lambda text: plain(text) if text.isascii() or not odd(text) else strict(text)


@functools.cache
def byte_letters() -> tuple[str, ...]:
    """The printable character that stands for each byte in byte-level vocabularies: printable Latin-1 bytes stand for
    themselves, the others take the code points from 256 on, in order."""
    own = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = {b: chr(256 + i) for i, b in enumerate(b for b in range(256) if b not in set(own))}
    return tuple(rest.get(b, chr(b)) for b in range(256))


@functools.cache
def letter_bytes() -> dict[str, int]:
    return {c: b for b, c in enumerate(byte_letters())}


#: Words remembered by a worker process.
REMEMBERED = 500_000
_ENDS = frozenset(".,;:!?")


class Texts:
    """Values of whole texts put together from those of their words, so that only new words are split and encoded.

    A single space or line end between two other characters always begins a pre-token (a space goes to what follows
    it, a line end stands alone). So the pre-tokens of a text are those of its lines' first words, of its further words
    with their space, and the line ends. Texts with longer runs of white space are split whole.

    ``encode`` gives the values of a list of different pre-tokens; ``fold`` makes one value of several.
    """

    def __init__(self, encode, fold, most: int = REMEMBERED):
        self.encode, self.fold, self.most = encode, fold, most
        self.split, self.first, self.after = splitter(), {}, {}
        (self.line_end,) = encode(["\n"])

    def _pieces(self, word: str, space: str) -> list[str]:
        if word.isalpha():
            return [space + word]
        if word[:-1].isalpha() and word[-1] in _ENDS:
            return [space + word[:-1], word[-1]]
        return self.split(space + word)

    def _values(self, split: list[list[str]]) -> list:
        new = list({p for pieces in split for p in pieces})
        value, fold = dict(zip(new, self.encode(new))), self.fold
        return [value[p[0]] if len(p) == 1 else fold([value[x] for x in p]) for p in split]

    def _learn(self, words: list[str], space: str, known: dict) -> None:
        values = self._values([self._pieces(w, space) for w in words])
        known.update((w, v if w and not w[0].isspace() and not w[-1].isspace() else None) for w, v in zip(words, values))

    def __call__(self, texts: list[str]) -> list:
        cuts, first, after = [], set(), set()
        for text in texts:
            heads, tails = [], []
            for line in text.split("\n"):
                head, *tail = line.split(" ")
                heads.append(head)
                tails.append(tail)
                after.update(tail)
            first.update(heads)
            cuts.append((heads, tails))
        if len(self.first) + len(self.after) + len(first) + len(after) > self.most:
            self.first.clear()
            self.after.clear()
        self._learn(list(first.difference(self.first)), "", self.first)
        self._learn(list(after.difference(self.after)), " ", self.after)
        out, slow, one, more = [], [], self.first, self.after.__getitem__
        for i, (heads, tails) in enumerate(cuts):
            values = []
            for head, tail in zip(heads, tails):
                values.append(self.line_end)
                values.append(one[head])
                values.extend(map(more, tail))
            try:
                out.append(self.fold(values[1:]) if texts[i] else self.fold([]))
            except TypeError:  # a word with white space at its ends
                out.append(None)
                slow.append(i)
        for i, v in zip(slow, self._values([self.split(texts[i]) for i in slow])):
            out[i] = v
        return out
