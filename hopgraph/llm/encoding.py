"""Exact, cached encoding of whole texts with a byte-level BPE file of the tokenizers library.

A text is cut before every single space that stands between two characters other than white space.
The pre-tokenizer of a byte-level BPE ends a word at each such place, so the pieces encode one by one
to the same ids as the whole. Pieces repeat a great deal, so each is encoded once per worker.
"""

from __future__ import annotations

import os
from array import array
from codecs import charmap_decode

import numpy as np

from hopgraph.llm.batches import release

#: Pieces that a worker remembers; some 200 bytes each. They are held in two generations: when the younger has
#: half of them it becomes the older, whose pieces come back when asked for again and else are forgotten with it.
CACHE_PIECES = 1_000_000

#: The public byte alphabet of byte-level BPE: printable bytes stand for themselves, others from U+0100 on.
_PRINTABLE = [*range(33, 127), *range(161, 173), *range(174, 256)]
BYTE_CHARS = {b: 256 + k for k, b in enumerate(sorted(set(range(256)) - set(_PRINTABLE)))}
_CHARMAP = "".join(chr(BYTE_CHARS.get(b, b)) for b in range(256))


#: Signs that, in a row after a word's letters, are one more word to the pre-tokenizer.
MARKS = r"""!"#$%&()*+,-./:;<=>?@[\]^_`{|}~"""


class _Tails(dict):
    """Ids of rows of MARKS."""

    def __init__(self, owner: PieceEncoder):
        super().__init__()
        self.owner = owner

    def __missing__(self, tail: str) -> bytes:
        (ids,) = self.owner.plain([tail])
        if len(self) < 10_000:
            self[tail] = ids
        return ids


class _Pieces(dict):
    """Ids of pieces, worked out when first asked for; None for a piece whose cut isn't safe."""

    def __init__(self, owner: PieceEncoder, lead: str, older: dict | None = None):
        super().__init__()
        self.owner, self.lead = owner, lead  # lead: the space before the piece, or nothing
        self.older = older or {}

    def _word(self, word: str) -> bytes:
        """A run of letters, with its lead, is one word to the pre-tokenizer."""
        seen = word if word.isascii() else charmap_decode(word.encode(), "strict", _CHARMAP)[0]
        return array("I", [token.id for token in self.owner.model.tokenize("Ġ" + seen if self.lead else seen)]).tobytes()

    def __missing__(self, piece: str) -> bytes | None:
        if piece in self.older:
            ids = dict.__getitem__(self.older, piece)
        elif piece.isalpha():
            ids = self._word(piece)
        elif not piece or piece[0].isspace() or piece[-1].isspace():
            ids = None
        elif (core := piece.rstrip(MARKS)).isalpha():
            ids = self[core] + self.owner.tails[piece[len(core) :]]
        elif "\n" in piece and None not in (parts := self._lines(piece)):
            return self.owner.newline.join(parts)  # seldom seen again, so not remembered
        else:
            (ids,) = self.owner.plain([self.lead + piece])
        self[piece] = ids
        return ids

    def _lines(self, piece: str) -> list[bytes | None]:
        """A line feed between characters other than white space is a word of its own."""
        first, *rest = piece.split("\n")
        return [self[first], *map(self.owner.heads.__getitem__, rest)]


class PieceEncoder:
    """Ids of texts as little-endian unsigned 32-bit integers."""

    def __init__(self, path: str, cache_pieces: int = CACHE_PIECES):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True  # their strings in a text are ordinary text
        self.model = self.tokenizer.model
        self.model._resize_cache(0)  # this class remembers; the model's own memory of pieces would only cost time
        self.n_ids = self.tokenizer.get_vocab_size()
        self.cache_pieces = cache_pieces
        self.tails = _Tails(self)
        (self.newline,) = self.plain(["\n"])
        self.spaced, self.heads = _Pieces(self, " "), _Pieces(self, "")

    def plain(self, texts: list[str]) -> list[bytes]:
        """The same ids without any memory."""
        found = self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)
        return [np.array(e.ids, dtype="<u4").tobytes() for e in found]

    def _one(self, text: str) -> bytes:
        head, *rest = text.split(" ")
        if rest or head:
            try:
                return self.heads[head] + b"".join(map(self.spaced.__getitem__, rest))
            except TypeError:  # None: a cut beside other white space would not be safe
                pass
        return self.plain([text])[0]

    def encode(self, texts: list[str]) -> list[bytes]:
        """One bytes object of ids for each text; an empty text has none."""
        out = []
        for text in texts:
            if len(self.spaced) + len(self.heads) > self.cache_pieces // 2:
                self._age()
            out.append(self._one(text))
        return out

    def _age(self) -> None:
        self.spaced.older = self.heads.older = {}
        self.spaced, self.heads = _Pieces(self, " ", self.spaced), _Pieces(self, "", self.heads)

    def forget(self) -> None:
        """Give the remembered pieces' memory back."""
        self.spaced, self.heads = _Pieces(self, " "), _Pieces(self, "")


_held: dict[str, PieceEncoder] = {}


def encoder(path: str) -> PieceEncoder:
    """The encoder of this worker process for the file at `path`."""
    if path not in _held:
        _held[path] = PieceEncoder(path)
    return _held[path]


def forget() -> None:
    """Free what this worker's encoders remember, for a task that needs the memory and encodes nothing."""
    for held in _held.values():
        held.forget()
    release()


def default_tokenizer() -> str:
    """The byte-level BPE file that the queries use; every operator takes another path too."""
    from hopgraph import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")
