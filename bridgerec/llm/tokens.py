"""Exact library encodings of whole texts, each distinct piece encoded once.

Byte-level pre-tokenisers of the kind used here never put a white-space
character and the non-white-space character before it into one pre-token.
So a text can be cut before every ASCII white space that follows a character
which is surely no white space, and the library's ids of the pieces,
concatenated, are its ids of the text. Pieces repeat a lot: each distinct one
goes through the library once per worker, and ids are gathered with numpy.

Null texts read as empty; a text without a safe cut is one piece, however long.
"""

from __future__ import annotations

import base64
import functools
import itertools
import os
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from .common import binary_array, slices, text_view

_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_SOLID = np.zeros(256, bool)
_SOLID[0x21:0x7F] = True
_LEAD = np.zeros(256, bool)
_LEAD[0xC3:0xE0] = True  # two-byte characters U+00C0 to U+07FF hold no white space
#: A punctuation mark behind an ASCII letter starts a pre-token as well. (No mark here is part of a special string.)
_LETTER = np.zeros(256, bool)
_LETTER[65:91] = _LETTER[97:123] = True
_MARK = np.zeros(256, bool)
_MARK[list(b".,;:!?")] = True
#: Distinct pieces a worker remembers before it starts anew, pieces in one library call, text bytes in one step.
REMEMBERED, JOINED, STEP_BYTES = 200_000, 200, 4 << 20


def safe_cuts(data: np.ndarray, doc_offsets: np.ndarray) -> np.ndarray:
    """Sorted piece starts of concatenated texts, with every text's start and the end."""
    if not len(data):
        return np.unique(doc_offsets)
    before = np.zeros(len(data), bool)
    before[1:] = _SOLID[data[:-1]]
    before[2:] |= _LEAD[data[:-2]] & (data[1:-1] >= 0x80)
    cut = _SPACE[data] & before
    cut[1:] |= _MARK[data[1:]] & _LETTER[data[:-1]]
    cut[doc_offsets[:-1][doc_offsets[:-1] < len(data)]] = True
    return np.append(np.flatnonzero(cut), len(data))


class PieceEncoder:
    """Ids, or only counts, for batches of texts.

    ``encode`` maps texts to id lists; ``sizes`` has each id's bytes. New
    pieces that start with white space and end with a solid character can
    follow each other in one library call; sizes tell whose the ids are.
    """

    def __init__(self, encode: Callable[[list[str]], list], sizes: np.ndarray):
        self._encode, self._sizes = encode, sizes
        self._forget()

    def _forget(self) -> None:
        self._pieces = pa.array([], pa.large_binary())
        self._flat: list[np.ndarray] = [np.zeros(0, np.uint32)]
        self._count = np.zeros(0, np.int64)

    def _learn(self, new: pa.Array) -> None:
        data, off = text_view(new)
        last = data[off[1:] - 1]
        joins = _SPACE[data[off[:-1]]] & (_SOLID[last] | ((last >= 0x80) & _LEAD[data[np.maximum(off[1:] - 2, 0)]]))
        order = np.append(np.flatnonzero(joins), np.flatnonzero(~joins))
        new = new.take(pa.array(order))
        data, off = text_view(new)
        n = int(joins.sum())
        edges = np.append(np.arange(0, n, JOINED), np.arange(n, len(new) + 1))
        raw, found = data.tobytes(), []
        for lo in range(0, len(edges) - 1, 64):
            part = off[edges[lo : lo + 65]]
            found += self._encode([raw[a:b].decode() for a, b in zip(part[:-1], part[1:], strict=True)])
        flat = np.fromiter(itertools.chain.from_iterable(found), np.uint32)
        ends = np.searchsorted(np.cumsum(self._sizes[flat]), off[1:], "right")
        if ends[-1] != len(flat) or int(self._sizes[flat].sum()) != int(off[-1]):
            raise ValueError("the tokenizer's ids do not cover the bytes of their text")
        self._pieces = pa.concat_arrays([self._pieces, new])
        self._flat.append(flat)
        self._count = np.append(self._count, np.diff(np.append(0, ends)))

    def _known(self, distinct: pa.Array) -> np.ndarray:
        """Where each distinct piece is among the remembered ones."""
        at = pc.index_in(distinct, value_set=self._pieces)
        if at.null_count:
            if len(self._pieces) > REMEMBERED:
                self._forget()
                at = pc.index_in(distinct, value_set=self._pieces)
            self._learn(distinct.filter(pc.is_null(at)))
            at = pc.index_in(distinct, value_set=self._pieces)
        return at.to_numpy().astype(np.int64)

    def _codes(self, data: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """The remembered place of each piece in turn."""
        coded = binary_array(data, starts).dictionary_encode()
        return self._known(coded.dictionary)[coded.indices.to_numpy()]

    def _coded(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The remembered place of each piece in turn, and the first piece of each text."""
        starts = safe_cuts(data, offsets)
        return self._codes(data, starts), np.searchsorted(starts, offsets)

    def counts(self, arr: pa.Array) -> np.ndarray:
        data, offsets = text_view(arr)
        out = np.zeros(len(offsets) - 1, np.int64)
        for lo, hi in slices(offsets, STEP_BYTES):
            off = offsets[lo : hi + 1]
            if off[-1] > off[0]:
                at, first = self._coded(data[off[0] : off[-1]], off - off[0])
                out[lo:hi] = np.diff(np.append(0, np.cumsum(self._count[at]))[first])
        return out

    def _gathered(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of the pieces at these places, one after another, and bounds of the pieces among them."""
        self._flat = [np.concatenate(self._flat)]
        begin = np.cumsum(self._count) - self._count
        n = self._count[at]
        ends = np.cumsum(n)
        take = np.repeat((begin[at] - (ends - n)).astype(np.int32), n) + np.arange(int(ends[-1]) if len(ends) else 0, dtype=np.int32)
        return self._flat[0][take], np.append(0, ends)

    def pieces(self, data: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of given pieces, and bounds of the pieces among them. ``starts`` ends with the data's end."""
        return self._gathered(self._codes(data, starts) if len(data) else np.zeros(0, np.int64))

    def ids(self, arr: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
        """Runs of rows [lo, hi): their ids one after another, and hi - lo + 1 bounds among them."""
        data, offsets = text_view(arr)
        for lo, hi in slices(offsets, STEP_BYTES):
            off = offsets[lo : hi + 1]
            if off[-1] == off[0]:
                yield lo, hi, np.zeros(0, np.uint32), np.zeros(hi - lo + 1, np.int64)
                continue
            at, first = self._coded(data[off[0] : off[-1]], off - off[0])
            ids, bounds = self._gathered(at)
            yield lo, hi, ids, bounds[first]


def tokenizer_path(name: str) -> str:
    """A public vocabulary file on this machine (each executor has the package)."""
    from bridgerec import _tokenizer_assets

    return _tokenizer_assets.path(name)


@functools.lru_cache(maxsize=2)
def json_encoder(name: str) -> PieceEncoder:
    """One encoder a Python worker for a ``tokenizers`` file; special strings in texts as the library's default has it."""
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(name if os.sep in name else tokenizer_path(name))
    tok.no_truncation()
    tok.no_padding()
    # Byte-level token strings have one character a byte; added tokens stand for themselves.
    own = {i: len(t.content.encode()) for i, t in tok.get_added_tokens_decoder().items()}
    vocab = tok.get_vocab(with_added_tokens=True)
    sizes = np.zeros(max(vocab.values()) + 1, np.int64)
    for t, i in vocab.items():
        sizes[i] = own.get(i, len(t))
    return PieceEncoder(lambda texts: [e.ids for e in tok.encode_batch_fast(texts, add_special_tokens=False)], sizes)


@functools.lru_cache(maxsize=2)
def rank_encoding(name: str):
    """A ``tiktoken`` encoding from a rank file, without special tokens, and its token bytes by id."""
    from bridgerec import _tokenizer_assets
    import tiktoken

    with open(name if os.sep in name else tokenizer_path(name), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    words = [b""] * (max(ranks.values()) + 1)
    for w, i in ranks.items():
        words[i] = w
    return tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}), words


@functools.lru_cache(maxsize=2)
def rank_encoder(name: str) -> PieceEncoder:
    enc, words = rank_encoding(name)
    return PieceEncoder(lambda texts: [enc.encode_ordinary(t) for t in texts], np.array([len(w) for w in words], np.int64))
