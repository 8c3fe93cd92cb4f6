"""Exact tokenisation with a bounded memo of space-delimited segments.

The pre-tokenisers used here never join characters across a single space that ends a white-space
run, so a text is a concatenation of segments that can be encoded on their own. Texts where that
does not hold (a space followed by more white space, special strings) go to the library whole.
Segments repeat far more often than texts: each worker remembers a bounded number of
them, and of the pre-tokens within them. A new segment of Latin letters goes straight to the library's
model, pre-token by pre-token, which skips its per-call work.
"""

from __future__ import annotations

import json
import os
import re

import numpy as np

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")

#: Entries in each of the two generations of a memo.
MEMO = 300_000
#: Longer segments are encoded each time.
LONGEST = 64

_UNEVEN = re.compile(r" \s")
_WORD = re.compile("([A-Za-zÀ-ÖØ-öø-ÿ]+)([.,]?)")
_LETTERS = re.compile(" [A-Za-zÀ-ÖØ-öø-ÿ]+")
_LATIN = re.compile("[\n!-~À-ÖØ-öø-ÿ]+")


def public_path(name: str) -> str:
    from domrank import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_letters() -> dict[int, str]:
    """The printable stand-in of each byte in byte-level vocabularies: printable Latin-1 stands for
    itself, the rest follow from U+0100 on."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(own)]
    return {b: chr(b) for b in own} | {b: chr(256 + i) for i, b in enumerate(rest)}


class _Memo(dict):
    """Segments after a space and their ids; what is missing is taken from the old generation or encoded."""

    def __init__(self, encode):
        self.encode, self.old = encode, {}

    def __missing__(self, segment: str) -> bytes:
        x = self.old.get(segment)
        if x is None:
            x = self.encode(segment)
        if len(segment) <= LONGEST:
            self[segment] = x
        return x

    def next(self, most: int) -> "_Memo":
        """This memo, or where it is full an empty one that looks here for what it misses."""
        if len(self) <= most:
            return self
        self.old = {}
        young = _Memo(self.encode)
        young.old = self
        return young


class SegmentEncoder:
    """Encode texts to little-endian id bytes, equal to ``Tokenizer.encode(add_special_tokens=False)``.

    ``keeps_space``: the tokeniser glues a space to the next word (byte-level BPE); otherwise white
    space only separates and letters are lower-cased. ``width``: bytes per id.
    """

    def __init__(self, path: str, keeps_space: bool, width: int = 4, memo: int = MEMO):
        import regex
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        self.tok.no_truncation()
        self.tok.no_padding()
        self.model = self.tok.model
        self.keeps_space, self.dtype, self.size, self.width = keeps_space, np.dtype(f"<u{width}"), memo, width
        self.special = [t.content for t in self.tok.get_added_tokens_decoder().values()]
        self.marks = sorted({s[:2] for s in self.special})
        self.letters = byte_letters()
        self.glue = self.letters[32] if keeps_space else ""
        if keeps_space:
            from domrank import _tokenizer_assets

            self.pieces = regex.compile(_tokenizer_assets.PATTERN).findall
        else:
            pre = json.loads(self.tok.to_str())["pre_tokenizer"]["pretokenizers"][0]
            self.pieces = regex.compile(pre["pattern"]["Regex"]).findall
        self.bytes_of = [i.to_bytes(width, "little") for i in range(min(self.tok.get_vocab_size(), 1 << 8 * width))]
        self.ends = {m: self.piece(m) for m in ".,"}
        self.memo = _Memo(self.segment)
        self.heads = _Memo(self.head)
        self.inner = _Memo(self.piece)

    def plain(self, text: str) -> bool:
        """Whether the segments of ``text`` can be encoded on their own."""
        if any(m in text for m in self.marks) and any(s in text for s in self.special):
            return False
        return not self.keeps_space or _UNEVEN.search(text) is None

    def whole(self, text: str) -> bytes:
        return np.array(self.tok.encode(text, add_special_tokens=False).ids, dtype=self.dtype).tobytes()

    def piece(self, piece: str, glue: str = "") -> bytes:
        """Ids of one pre-token."""
        if not piece.isascii() or not piece.isalnum():
            piece = piece.encode().decode("latin-1").translate(self.letters)
        found = self.model.tokenize(glue + piece)
        return self.bytes_of[found[0].id] if len(found) == 1 else b"".join([self.bytes_of[t.id] for t in found])

    def segment(self, text: str) -> bytes:
        """Ids of ``text`` after a space."""
        m = _WORD.fullmatch(text)
        if m:
            word, mark = m.groups()
            if not mark:
                return self.piece(word if self.keeps_space else word.lower(), self.glue)
            return self.memo[word] + self.ends[mark]
        if not _LATIN.fullmatch(text):
            return self.whole(" " + text if self.keeps_space else text)
        if not self.keeps_space:
            return b"".join([self.memo[p] if p.isalpha() else self.inner[p] for p in self.pieces(text.lower())])
        first, *rest = self.pieces(" " + text)
        return (self.memo[first[1:]] if _LETTERS.fullmatch(first) else self.piece(first)) + b"".join(map(self.inner.__getitem__, rest))

    def head(self, text: str) -> bytes:
        """Ids of ``text`` where no space precedes."""
        if not text:
            return b""
        if _LATIN.fullmatch(text):
            return b"".join(map(self.inner.__getitem__, self.pieces(text if self.keeps_space else text.lower())))
        return self.whole(text)

    def ids(self, text: str) -> bytes:
        if not self.plain(text):
            return self.whole(text)
        parts = iter(text.split(" "))
        return self.heads[next(parts)] + b"".join(map(self.memo.__getitem__, parts))

    def encode_batch(self, texts: list[str]) -> list[bytes]:
        """Id bytes of each text."""
        out = [self.ids(t) for t in texts]
        self.memo = self.memo.next(self.size)
        self.heads = self.heads.next(self.size // 8)
        self.inner = self.inner.next(self.size)
        return out


_ENCODERS: dict[tuple, SegmentEncoder] = {}


def encoder(path: str, keeps_space: bool, width: int) -> SegmentEncoder:
    """The encoder of this worker, kept between tasks."""
    key = (path, keeps_space, width)
    if key not in _ENCODERS:
        _ENCODERS[key] = SegmentEncoder(path, keeps_space, width)
    return _ENCODERS[key]
