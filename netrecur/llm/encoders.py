"""Whole-text encoding with public tokenizer files, sped up by a chunk cache.

A text is cut at places where the tokenizer's own splitting always cuts, each
distinct chunk is encoded by the tokenizers library, and the id bytes are joined.
Encodings of chunks are kept per Python worker in two generations, so frequent
chunks stay when the cache turns over.  Texts for which the cutting is not certain
(spellings of special tokens, white space outside ASCII) go to the library whole.
"""

from __future__ import annotations

import os
import re
import struct

#: UTF-8 of white space outside ASCII, and control characters that some engines count as white space.
_ODD_SPACE = re.compile(rb"[\x1c-\x1f]|\xc2[\x85\xa0]|\xe1\x9a\x80|\xe1\xa0\x8e|\xe2\x80[\x80-\x8b\xa8\xa9\xaf]|\xe2\x81[\x9f\xa0]|\xe3\x80\x80|\xef\xbb\xbf")
_ODD_LEADS = (b"\xc2", b"\xe1", b"\xe2", b"\xe3", b"\xef")
_CONTROL = (b"\x1c", b"\x1d", b"\x1e", b"\x1f")
_RUNS = re.compile(rb"[ \t-\r]*[^ \t-\r]+|[ \t-\r]+")
#: White space that is not a lone space or line feed, and the mark that the fast cut inserts.
_RUN_SIGNS = (b"  ", b" \n", b"\n ", b"\n\n", b"\t", b"\r", b"\x0b", b"\x0c", b"\0")
_GENERATION = 400_000
_LONGEST_KEPT = 64
#: Letters that are one code point in every normal form in use and fold alike everywhere: ASCII and Latin-1.
_LETTERS = rb"(?:[A-Za-z]|\xc3[\x80-\x96\x98-\xb6\xb8-\xbf])+"
#: A run of ASCII marks; no apostrophe, which may open a contraction.
_MARKS = rb"[!-&(-/:-@\[-`{-~]*"
#: The public byte-to-letter table of byte-level BPE: printable bytes stand for themselves, the others follow from U+0100 on.
_PRINTABLE = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
_BYTE_LETTERS = {b: chr(0x100 + i) for i, b in enumerate(b for b in range(256) if b not in _PRINTABLE)}


class _Generations(dict):
    """Chunk to id bytes; what is missing is taken from the older generation or encoded."""

    def __init__(self, encode):
        self.encode, self.old = encode, {}

    def __missing__(self, chunk: bytes) -> bytes:
        ids = self.old.get(chunk)
        if ids is None:
            ids = self.encode(chunk)
        if len(chunk) <= _LONGEST_KEPT:
            self[chunk] = ids
        return ids

    def turn_over(self) -> None:
        if len(self) > _GENERATION:
            self.old = dict(self)
            self.clear()


class Encoder:
    """UTF-8 texts to id bytes (little-endian unsigned 32-bit) with one tokenizer file."""

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)

        def same(a: str, b: str) -> bool:
            ids = [self.tokenizer.encode(x, add_special_tokens=False).ids for x in (a, b)]
            return ids[0] == ids[1]

        #: Whether white space only separates, and whether ASCII capitals only fold.
        self.drops_space = same(" a \n b", "a b") and same("  a b", "a b")
        self.folds = same("THE Abc É", "the abc é")
        self.model = self.tokenizer.model
        self.shape = re.compile(b"(" + (b"" if self.drops_space else b" ?") + _LETTERS + b")" + _MARKS + rb"\Z")
        self.known = _Generations(self._chunk)

    def chunks(self, text: bytes) -> list[bytes]:
        if b"<|" in text:
            return [text]
        if self.drops_space:
            return (text.lower() if self.folds else text).split()
        if not text.isascii() and any(c in text for c in _ODD_LEADS) and _ODD_SPACE.search(text) or any(c in text for c in _CONTROL):
            return [text]
        if any(sign in text for sign in _RUN_SIGNS):
            return _RUNS.findall(text)
        chunks = text.replace(b" ", b"\0 ").replace(b"\n", b"\0\n").split(b"\0")
        return chunks if chunks[0] else chunks[1:]

    def _run(self, text: str) -> bytes:
        ids = [t.id for t in self.model.tokenize(text)]
        return struct.pack(f"<{len(ids)}I", *ids)

    def _chunk(self, chunk: bytes) -> bytes:
        """Encode one chunk.

        A run of plain letters, or one and then a run of marks, splits in just those
        runs, so the library's model can take them without the normaliser and the
        splitter, which cost most of the time.  All else takes the whole way.
        """
        if chunk.isalpha() and (self.drops_space or not self.folds):
            return self._run(chunk.decode())
        if not self.drops_space and chunk[1:].isalpha() and chunk[:1] == b" ":
            return self._run(_BYTE_LETTERS[0x20] + chunk[1:].decode())
        shape = self.shape.match(chunk)
        if not shape:
            ids = self.tokenizer.encode_batch_fast([chunk.decode()], add_special_tokens=False)[0].ids
            return struct.pack(f"<{len(ids)}I", *ids)
        end = shape.end(1)
        if end < len(chunk):
            return self.known[chunk[:end]] + self.known[chunk[end:]]
        text = chunk.decode()
        return self._run((text.lower() if self.folds else text).encode().decode("latin-1").translate(_BYTE_LETTERS))

    def encode(self, texts: list[bytes]) -> list[bytes]:
        self.known.turn_over()
        known = self.known.__getitem__
        return [b"".join(map(known, self.chunks(t))) for t in texts]


_ENCODERS: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """This worker's encoder for a file; kept while the worker lives."""
    if path not in _ENCODERS:
        _ENCODERS.clear()  # one vocabulary and cache at a time
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


def public_path(name: str) -> str:
    from netrecur import _tokenizer_assets

    return _tokenizer_assets.path(name)
