"""Token ids by the tokenizers library, with bounded caches of the ids of words.

Merges never cross the borders of pre-tokens, and white-space borders are pre-token borders for both
kinds of vocabulary used here, so a text's ids are the ids of its words one after the other. Words of
common Latin letters are cut into pre-tokens here and given to the library's merge model; any other
word goes through the whole library, and a text whose white space makes a border doubtful goes to it
uncut. Ids are kept as little-endian integers of 2 bytes where the vocabulary allows, else 4.
"""

from __future__ import annotations

import re
from array import array
from collections.abc import Callable, Iterator

#: Entries of a worker's caches; beyond that they start anew (about 150 bytes each).
CACHE_WORDS = 500_000

LETTERS = "A-Za-z\\xc0-\\xd6\\xd8-\\xf6\\xf8-\\u012f\\u0131-\\u017e"
OTHERS = "!-/:-@\\[-`{-~\\xa1-\\xa9\\xab\\xac\\xae-\\xb1\\xb4\\xb6-\\xb8\\xbb\\xbf\\xd7\\xf7"
#: Words cut here; in them letters, digits and other signs mean the same to Python and to the library.
COMMON = re.compile(f"[{LETTERS}0-9{OTHERS}\n]+")
#: Cuts of the two kinds of vocabulary, for common words (fixed values of the vocabularies' files).
SUFFIXES = "'s|'t|'re|'ve|'m|'ll|'d"
SPACED = re.compile(f"{SUFFIXES}| ?[{LETTERS}]+| ?[0-9]+| ?[{OTHERS}]+|\\s+(?!\\S)|\\s+")
PLAIN = re.compile(f"{SUFFIXES}|[{LETTERS}]+|[0-9]|[{OTHERS}]+")

#: White space other than the space and the line feed.
RARE_SPACE = re.compile("[\\t\\r\\x0b\\x0c\\x1c-\\x1f\\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000]")
#: A space that is not followed by a visible character (the border is not before it), and characters
#: that are white space for Python only.
ODD_SPACE = re.compile(r" (?=\s|$)|[\x1c-\x1f]")
ODD_CONTROL = re.compile(r"[\x1c-\x1f]")


def doubtful(text: str, spaced: bool) -> bool:
    """Whether borders at white space could differ from the library's."""
    if not spaced:
        return ODD_CONTROL.search(text) is not None
    if "  " in text or " \n" in text or text[-1:] == " ":
        return True
    return RARE_SPACE.search(text) is not None and ODD_SPACE.search(text) is not None


def byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in byte-level vocabularies: itself if visible, else the next from 256."""
    visible = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(visible)]
    return {b: chr(b) for b in visible} | {b: chr(256 + i) for i, b in enumerate(hidden)}


class WordEncoder:
    """Encodes texts to packed ids. spaced: a word's ids depend on the space before it (byte-level kind);
    else white space goes and letters become lower case (kind with word ends)."""

    def __init__(self, path: str, spaced: bool) -> None:
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True  # their strings in a text are ordinary text
        self.model = self.tokenizer.model
        self.spaced = spaced
        self.width = 2 if self.tokenizer.get_vocab_size() <= 1 << 16 else 4
        self.code = "H" if self.width == 2 else "I"
        self.letters = byte_letters()
        self.cut = (SPACED if spaced else PLAIN).findall
        self.pieces = Known(self.piece)
        self.words = Known(lambda word: self.word((" " if spaced else "") + word, word))
        self.first = Known(lambda word: self.word(word, word))

    def whole(self, text: str) -> bytes:
        return array(self.code, self.tokenizer.encode(text, add_special_tokens=False).ids).tobytes()

    def piece(self, piece: str) -> bytes:
        if piece.isascii() and piece.isprintable():  # only the space has a letter of its own
            text = piece.replace(" ", self.letters[32])
        else:
            text = piece.encode().decode("latin-1").translate(self.letters)
        found = self.model.tokenize(text)
        return array(self.code, [t.id for t in found]).tobytes()

    def word(self, text: str, word: str) -> bytes:
        common = COMMON.fullmatch(word)
        if common and not self.spaced:
            text = text.lower()  # in a text with letters whose case is the library's affair
        if common and word.isascii() and word.isalpha():  # one piece
            return self.pieces[text]
        if common:
            return b"".join(map(self.pieces.__getitem__, self.cut(text)))
        return self.whole(text)

    def encode(self, texts: list[str]) -> Iterator[bytes]:
        """Packed ids of each text, in order; texts should be few megabytes together."""
        for cache in (self.words, self.pieces, self.first):
            if len(cache) > CACHE_WORDS:
                cache.clear()
        ids, first, join = self.words.__getitem__, self.first.__getitem__, b"".join
        for text in texts:
            if doubtful(text, self.spaced):
                yield self.whole(text)
            elif self.spaced:
                words = text.split(" ")
                yield first(words[0]) + join(map(ids, words[1:]))
            else:
                yield join(map(ids, (text.lower() if text.isascii() else lowered(text)).split()))


class Known(dict):
    """Ids by word; those asked for the first time are made."""

    def __init__(self, make: Callable[[str], bytes]) -> None:
        self.make = make

    def __missing__(self, key: str) -> bytes:
        found = self[key] = self.make(key)
        return found


_ENCODERS: dict[tuple[str, bool], WordEncoder] = {}


def encoder_of(path: str, spaced: bool) -> WordEncoder:
    """The worker's encoder: tasks that follow one another in a worker share the file once read and the caches."""
    if (path, spaced) not in _ENCODERS:
        _ENCODERS[path, spaced] = WordEncoder(path, spaced)
    return _ENCODERS[path, spaced]


def relieve() -> None:
    """Gives back what earlier tasks left in this worker: workers outlive stages, and stages that don't encode have no use
    for the caches (some 200 MB) and the freed buffers that Arrow keeps."""
    import gc

    import pyarrow as pa

    if _ENCODERS:
        _ENCODERS.clear()
        gc.collect()  # encoder and caches refer to one another
    pa.default_memory_pool().release_unused()


def lowered(text: str) -> str:
    """Lower case where Python and the library agree letter by letter, else the text itself."""
    return text.lower() if PLAIN_CASE.fullmatch(text) else text


PLAIN_CASE = re.compile("[\\x00-\\x7f\\xa0-\\u012f\\u0131-\\u017e]*")


def batches(texts: list[str | None], most: int = 2_000_000) -> Iterator[tuple[int, int]]:
    """Ranges of texts of about `most` characters together."""
    start = size = 0
    for i, t in enumerate(texts):
        if size and size + len(t or "") > most:
            yield start, i
            start, size = i, 0
        size += len(t or "")
    if start < len(texts):
        yield start, len(texts)


def encode_all(encoder: WordEncoder, texts: list[str | None]) -> Iterator[bytes]:
    for a, b in batches(texts):
        yield from encoder.encode([t or "" for t in texts[a:b]])


def encode_arrow(encoder: WordEncoder, texts) -> Iterator[bytes]:
    """encode_all() for an Arrow column, turned to Python texts a few thousand rows at a time."""
    for i in range(0, len(texts), 1_000):
        yield from encode_all(encoder, texts.slice(i, 1_000).to_pylist())
