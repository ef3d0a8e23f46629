"""Exact sub-word encoding with a memory of chunks already encoded.

A BPE model works on each pre-token alone, so the encoding of a text is the concatenation of the
encodings of its chunks wherever a chunk border is surely a pre-token border. Both kinds of
vocabulary used here have such borders at ASCII spaces and newlines:

* byte level: a lone space between two characters that are not white space opens a pre-token,
  and a lone newline between such characters is one itself;
* word level: white space separates pre-tokens and leaves no id.

Texts in which white space touches a space or newline are given to the library whole in the
byte-level case. Either way the ids are those of the tokenizers library for the whole text.
Texts come in groups; the chunks of a group that are new go to the library in one call.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np

REMEMBERED = 800_000  # chunks kept per worker; beyond that the memory starts anew
GROUP = 4_000_000  # characters of a group of texts
_SPACES = [c for c in map(chr, range(0x3001)) if c.isspace() and c not in " \n"] + ["\x00"]  # \x00: the mark that texts are cut at


def _latin(text: str) -> bool:
    """Whether all characters are below 256, where lower-casing is by single characters."""
    try:
        text.encode("latin-1")
    except UnicodeEncodeError:
        return False
    return True


class _Known(dict):
    """chunk -> ids as bytes. A chunk that isn't there is noted and stands as None for now."""

    def __init__(self):
        super().__init__()
        self.missed: list[str] = []

    def __missing__(self, chunk: str) -> None:
        self.missed.append(chunk)


class Encoder:
    """Encodes texts to byte strings of unsigned integers: dtype '<u2' if the vocabulary fits, else '<u4'."""

    def __init__(self, path: str):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        self.model.encode_special_tokens = True
        self.dtype = np.dtype("<u2" if self.model.get_vocab_size() <= 0xFFFF else "<u4")
        self.known = _Known()
        ids = lambda t: self.model.encode(t, add_special_tokens=False).ids
        self.byte_level = ids("a b") != ids("a") + ids("b")
        self.folds = ids("A") == ids("a")

    def whole(self, texts: list[str]) -> list[bytes]:
        """The library's encodings, without memory."""
        return [np.array(e.ids, dtype=self.dtype).tobytes() for e in self.model.encode_batch_fast(texts, add_special_tokens=False)]

    def _together(self, chunks: list[str]) -> list[bytes]:
        """Encodings of chunks that begin at a sure border: many go to the library as one text, and the tokens' places tell whose they are."""
        gap = 0 if self.byte_level else 1
        out: list[bytes] = []
        for at in range(0, len(chunks), 250):
            part = chunks[at : at + 250]
            found = self.model.encode((" " * gap).join(part), add_special_tokens=False)
            starts = np.cumsum([0, *(len(c) + gap for c in part)])
            places = np.fromiter((o[0] for o in found.offsets), dtype=np.int64, count=len(found.offsets))
            cuts = (np.searchsorted(places, starts) * self.dtype.itemsize).tolist()
            data = np.array(found.ids, dtype=self.dtype).tobytes()
            out += [data[i:j] for i, j in zip(cuts[:-1], cuts[1:], strict=True)]
        return out

    def _chunks(self, text: str) -> list[str]:
        if not self.byte_level:
            if self.folds and _latin(text):
                text = text.lower()  # as the library does; fewer chunks differ
            return text.replace("\n", " ").split(" ")
        if "  " in text or "\n\n" in text or " \n" in text or "\n " in text or text[:1] in " \n" or text[-1:] in " \n" or any(c in text for c in _SPACES):
            return [text]
        return text.replace(" ", "\x00 ").replace("\n", "\x00\n\x00").split("\x00")

    def group(self, texts: list[str]) -> list[bytes]:
        """Ids of whole texts."""
        if len(self.known) > REMEMBERED:
            self.known = _Known()
        known, parts, missed = self.known, [], []
        for text in texts:
            parts.append([*map(known.__getitem__, self._chunks(text))])
            missed.append(known.missed)
            known.missed = []
        new = set().union(*missed)
        bordered = [c for c in new if (c[:1] == " " or not self.byte_level) and len(c) <= 64 and not c.isspace()]
        rest = list(new.difference(bordered))
        fresh = dict(zip(bordered, self._together(bordered), strict=True))
        fresh |= zip(rest, self.whole(rest), strict=True)
        for row, gone in zip(parts, missed, strict=True):
            at = -1
            for chunk in gone:
                at = row.index(None, at + 1)
                row[at] = fresh[chunk]
        known.update((c, i) for c, i in fresh.items() if len(c) <= 64)
        return [b"".join(row) for row in parts]

    def __call__(self, texts: Iterable[str | None]) -> Iterator[bytes]:
        """Ids of each text in turn; null counts as the empty text."""
        held: list[str] = []
        size = 0
        for text in texts:
            held.append(text or "")
            size += len(held[-1])
            if size > GROUP:
                yield from self.group(held)
                held, size = [], 0
        yield from self.group(held)


_LOADED: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One encoder per vocabulary file and worker, so that its memory outlives a task."""
    if path not in _LOADED:
        _LOADED[path] = Encoder(path)
    return _LOADED[path]
