"""Token ids of the public word-end BPE, fast enough for whole corpora.

The vocabulary drops white space and never merges across it, so a chunk between blanks has
the same ids wherever it stands.  Chunks repeat; a worker keeps the ids of those it has
seen and asks the tokenizers library only for new ones.
"""

from __future__ import annotations

import functools
import os
from collections.abc import Iterable

import regex

END_ID = 2
#: Bytes that each of a worker's two caches may take; longer chunks than CACHED are not kept.
CACHE_BYTES = 32 << 20
CACHED = 64
#: About what an entry takes beside its characters and ids: a string, a bytes object and a dict slot.
_ENTRY = 180
#: Fixed value: the vocabulary's own split pattern.
PIECES = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")


def vocabulary() -> str:
    """The default vocabulary file; operators take another path as a parameter."""
    from conceptbridge import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def _byte_letters() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: itself where printable, else the next letter from 256 on."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(spare)) for b in range(256)]


class Encoder:
    """bytes of little-endian unsigned 32-bit ids, without special tokens."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.whole.encode_special_tokens = True  # their strings in a text are ordinary text
        self.model = self.whole.model
        self.letters = _byte_letters()
        self.ids = [i.to_bytes(4, "little") for i in range(self.whole.get_vocab_size())]
        self.seen: dict[str, bytes] = {"": b""}
        self.pieces: dict[str, bytes] = {}
        self.room = {id(self.seen): CACHE_BYTES, id(self.pieces): CACHE_BYTES}

    def _keep(self, cache: dict[str, bytes], key: str, got: bytes) -> None:
        if len(key) > CACHED:
            return
        left = self.room[id(cache)] - _ENTRY - 4 * len(key) - len(got)
        if left < 0:  # start anew: common words come back at once
            cache.clear()
            left = CACHE_BYTES
        cache[key] = got
        self.room[id(cache)] = left

    def _piece(self, piece: str) -> bytes:
        got = self.pieces.get(piece)
        if got is None:
            mapped = piece if piece.isascii() else "".join([self.letters[b] for b in piece.encode()])
            got = b"".join([self.ids[t.id] for t in self.model.tokenize(mapped)])
            self._keep(self.pieces, piece, got)
        return got

    def _chunk(self, chunk: str) -> bytes:
        if not chunk:
            return b""
        low = chunk.lower()
        if low.isascii() or max(low) < "ɐ":  # composed already, lower-cased letter by letter
            if low.isalpha():
                got = self._piece(low)
            elif low[-1] in ".," and low[:-1].isalpha():
                got = self._piece(low[:-1]) + self._piece(low[-1])
            elif chunk.isprintable():
                got = b"".join(map(self._piece, PIECES.findall(low)))
            else:
                got = self._plain(chunk)
        else:
            got = self._plain(chunk)
        self._keep(self.seen, chunk, got)
        return got

    def _plain(self, chunk: str) -> bytes:
        return b"".join([self.ids[i] for i in self.whole.encode(chunk, add_special_tokens=False).ids])

    def __call__(self, text: str | None) -> bytes:
        if not text:
            return b""
        chunks = text.replace("\n", " ").split(" ")
        found = list(map(self.seen.get, chunks))
        if None in found:
            found = [self._chunk(c) if f is None else f for c, f in zip(chunks, found, strict=True)]
        return b"".join(found)


@functools.lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    """One per worker process and vocabulary."""
    return Encoder(path)


def encoded(texts: Iterable[str | None], path: str, end_id: int = END_ID) -> Iterable[bytes]:
    """The ids of each text, then end_id."""
    encode, end = encoder(path), end_id.to_bytes(4, "little")
    for text in texts:
        yield encode(text) + end
