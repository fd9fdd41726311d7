"""Tokenizers of the installed library, with a bounded memory of the words they have seen."""

from __future__ import annotations

import os
import re
from array import array
from collections.abc import Callable, Iterable, Iterator
from itertools import chain, filterfalse

#: Words that one generation of a memory holds, for byte-level tokenizers and those that drop white space; there are two
#: generations, and the older goes when the younger is full.
GENERATION, SMALL_GENERATION = 400_000, 150_000
#: Texts whose unknown words are asked for together.
TEXTS = 64

#: Before a blank between visible characters a byte-level tokenizer always starts a new word, whatever stands around.
BREAK = re.compile(r"(?<=[\w!-~])(?=[ \n][\w!-~])")


#: A lone surrogate, which no text read from UTF-8 holds.
START = "\ud800"


def blank_words(text: str) -> list[bytes]:
    """Words between ASCII white space, for tokenizers that drop white space and never look across it."""
    return text.encode().split()


def single_blanks(text: str) -> bool:
    """Whether every white space is one space or line feed between visible characters."""
    flat = text.replace("\n", " ")
    if flat.isprintable():  # then it has no white space but spaces
        return "  " not in flat and flat[:1] != " " and flat[-1:] != " "
    return " ".join(text.split()) == flat


def visible_words(text: str) -> list[str]:
    """Words that a byte-level tokenizer with the usual pattern encodes independently.

    A word is kept without its leading space; one that has none begins with a line feed, or with START at a text's start.
    """
    if single_blanks(text):
        words = text.replace("\n", " \n").split(" ")
        words[0] = START + words[0]
        return words
    words = BREAK.split(text)
    return [START + words[0], *(w[1:] if w[0] == " " else w for w in words[1:])]


class WordMemory:
    """Encodes texts to little-endian unsigned 32-bit ids; ``library(words)`` gives the ids of words it is asked for."""

    def __init__(self, library: Callable[[list], Iterable[bytes]], words: Callable[[str], list], generation: int = GENERATION):
        self.library, self.words, self.generation = library, words, generation
        self.young: dict = {}
        self.old: dict = {}

    def many(self, texts: list[str]) -> list[bytes]:
        split = [self.words(t) for t in texts]
        get = self.young.get
        found = [list(map(get, words)) for words in split]
        holes = [[k for k, x in enumerate(ids) if x is None] for ids in found]
        missing = list(dict.fromkeys(words[k] for words, at in zip(split, holes, strict=True) for k in at))
        if missing:
            if len(self.young) + len(missing) > self.generation:
                self.old, self.young = self.young, {}
            known = list(map(self.old.get, missing))
            new = [k for k, x in enumerate(known) if x is None]
            for k, ids in zip(new, self.library([missing[k] for k in new]), strict=True):
                known[k] = ids
            fresh = dict(zip(missing, known, strict=True))
            self.young.update(fresh)
            for words, ids, at in zip(split, found, holes, strict=True):
                for k in at:
                    ids[k] = fresh[words[k]]
        return [b"".join(ids) for ids in found]

    def recall(self, word: str | bytes) -> bytes | None:
        """The ids of a word, if it is remembered."""
        ids = self.young.get(word)
        return self.old.get(word) if ids is None else ids

    def stream(self, texts: Iterable[str | None]) -> Iterator[bytes]:
        """The ids of each text (null: empty), in order."""
        waiting: list[str] = []
        for t in texts:
            waiting.append(t or "")
            if len(waiting) == TEXTS:
                yield from self.many(waiting)
                waiting = []
        if waiting:
            yield from self.many(waiting)


class Generation(dict):
    """Words and their ids; a word that is not there is taken over from the generation before, or encoded."""

    def __init__(self, encode: Callable[[bytes], bytes], before: dict):
        self.encode, self.before = encode, before

    def __missing__(self, word: bytes) -> bytes:
        ids = self.before.get(word)
        self[word] = ids = self.encode(word) if ids is None else ids
        return ids


class BlankMemory:
    """As WordMemory, of words between white space that are encoded one at a time: words are looked up as their ids are joined,
    so a text is gone through once, and nothing is kept of which words were missing."""

    def __init__(self, encode: Callable[[bytes], bytes], words: Callable[[str], list], generation: int = SMALL_GENERATION, trim: Callable[[], None] = lambda: None):
        self.encode, self.words, self.generation, self.trim = encode, words, generation, trim
        self.young = Generation(encode, {})

    def recall(self, word: bytes) -> bytes | None:
        """The ids of a word, if it is remembered."""
        ids = self.young.get(word)
        return self.young.before.get(word) if ids is None else ids

    def stream(self, texts: Iterable[str | None]) -> Iterator[bytes]:
        """The ids of each text (null: empty), in order."""
        for t in texts:
            if len(self.young) >= self.generation:
                self.young.before = {}
                self.young = Generation(self.encode, self.young)
            self.trim()
            yield b"".join(map(self.young.__getitem__, self.words(t or "")))


def alphabet() -> dict[int, int]:
    """The printable alphabet of byte-level vocabularies: visible Latin-1 stands for itself, other bytes follow from 256 on."""
    visible = {*range(33, 127), *range(161, 173), *range(174, 256)}
    others = iter(range(256, 512))
    return {b: b if b in visible else next(others) for b in range(256)}


#: Marks that stand behind letters as one match, however many there are.
TAIL = "!#$%&*,.:;<>?|"


class Matches:
    """Ids of what a pre-tokenizer's pattern matches, by the library's model; ``one`` remembers them, ``fresh`` does not."""

    def __init__(self, model: object, generation: int = GENERATION):
        self.model, self.letters, self.known, self.generation = model, alphabet(), {}, generation
        self.space = chr(self.letters[32])

    def fresh(self, match: str) -> bytes:
        return self.plain(match if match.isascii() and match.isalnum() else match.encode().decode("latin-1").translate(self.letters))

    def plain(self, match: str) -> bytes:
        """As fresh, of ASCII letters and digits."""
        return array("I", [x.id for x in self.model.tokenize(match)]).tobytes()

    def spaced(self, letters: str) -> bytes:
        """As fresh, of a space and letters."""
        if not letters.isascii():
            return self.fresh(" " + letters)
        return array("I", [x.id for x in self.model.tokenize(self.space + letters)]).tobytes()

    def one(self, match: str) -> bytes:
        ids = self.known.get(match)
        if ids is None:
            ids = self.known[match] = self.fresh(match)
        return ids

    def __call__(self, matches: list[str]) -> bytes:
        return b"".join(map(self.one, matches))

    def trim(self) -> None:
        if len(self.known) > self.generation:
            self.known.clear()


#: Words of these letters are in composed form already, and their lower case has no exceptions.
PLAIN = re.compile("[!-~\xa1-\xac\xae-\xb4\xb6-\xff]+")


def dropping(path: str) -> BlankMemory:
    """For a tokenizer that drops white space: the vocabulary file's own pattern and lower case, where they are these.

    Words of plain letters are cut here and encoded by the library's model; all others go through the whole library. The memory of
    words keeps what is encoded of letters alone.
    """
    import json

    import regex

    t = load(path)
    with open(path, encoding="utf-8") as f:
        steps = json.load(f)
    kinds = [x["type"] for x in steps["normalizer"]["normalizers"]]
    first = steps["pre_tokenizer"]["pretokenizers"][0]
    if kinds != ["NFC", "Replace", "Lowercase"] or (first["type"], first["behavior"], first["invert"]) != ("Split", "Removed", True):
        raise ValueError(f"{path} is no tokenizer of the kind that drops white space")
    cut, plain, ids = regex.compile(first["pattern"]["Regex"]).findall, PLAIN.fullmatch, Matches(t.model, SMALL_GENERATION)

    one, fresh, letters = ids.one, ids.fresh, ids.plain

    def encode(w: bytes) -> bytes:
        if w.isalpha():  # ASCII letters, which need no look at each
            return letters(w.lower().decode())
        if w[-1] in b".," and (body := w[:-1]).isalpha():
            return (recall(body) or letters(body.lower().decode())) + one(chr(w[-1]))
        x = w.decode()
        if not plain(x):
            return array("I", t.encode_batch_fast([x], add_special_tokens=False)[0].ids).tobytes()
        if (low := x.lower()).isalpha():
            return fresh(low)
        if low[-1] in ".," and (rest := low[:-1]).isalpha():
            return (recall(w[:-1]) or fresh(rest)) + one(low[-1])
        return ids(cut(low))

    known = BlankMemory(encode, blank_words, trim=ids.trim)
    recall = known.recall
    return known


def byte_level(path: str, pattern: str) -> WordMemory:
    """For a byte-level tokenizer: ``pattern`` cuts a word, and the library's model encodes each match once."""
    import regex

    cut, ids = regex.compile(pattern).findall, Matches(load(path).model)

    def library(words: list[str]) -> list[bytes]:
        ids.trim()
        one, fresh, spaced, out = ids.one, ids.fresh, ids.spaced, []
        for w in words:
            if w.isalpha():  # letters only: one match with its space, as are the marks behind letters; the memory of words keeps it
                out.append(spaced(w))
            elif (body := w.rstrip(TAIL)).isalpha():
                out.append((recall(body) or spaced(body)) + one(w[len(body) :]))
            elif w[:1] == "\n" and w[1:].isalpha():
                out.append(one("\n") + fresh(w[1:]))
            else:
                out.append(ids(cut(w[1:] if w[:1] == START else w if w[:1] == "\n" else " " + w)))
        return out

    known = WordMemory(library, visible_words)
    recall = known.recall
    return known


def load(path: str) -> object:
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    t.encode_special_tokens = True  # their strings in a text are ordinary text
    return t


_loaded: dict[tuple[str, str | None], WordMemory | BlankMemory] = {}


def memory(path: str, pattern: str | None = None) -> WordMemory | BlankMemory:
    """One memory per worker process and vocabulary file; with a pattern the tokenizer is byte-level and has that pattern."""
    if (path, pattern) not in _loaded:
        _loaded[path, pattern] = byte_level(path, pattern) if pattern else dropping(path)
    return _loaded[path, pattern]
