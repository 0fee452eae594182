"""Tokenising whole texts once per distinct word.

Both public vocabularies split a text at white space before anything else, so the ids of a
text are the ids of its space-delimited pieces in order.  A batch is cut into pieces and
dictionary-encoded by Arrow; distinct pieces are looked up in a bounded pool, and only new
ones reach the tokenizers library.  Texts in which definitions of white space could matter
(runs, tabs, control characters), and texts that hold the string of a special token, go to the
library whole.
"""

from __future__ import annotations

import os
import re
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

# fixed values: white space beside space and line feed, and characters on whose kind libraries differ
_ODD = r"\x{0}-\x{8}\x{e}-\x{1f}\x{85}\x{180e}\x{200b}\x{2060}\x{feff}"
_SPACES = r"\t\x{b}\x{c}\r\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}"
_BYTE_IRREGULAR = rf"[{_ODD}{_SPACES}]|[ \n][ \n]|^[ \n]|[ \n]$"
_WORD_IRREGULAR = rf"[{_ODD}]"

SLICE = 5_000_000  # bytes of text tokenised at once; four times as much needs 200 to 370 MB more in a worker, for up to 5 % less time
BATCH = 4_000_000  # bytes sent to a worker at once, so that a batch of documents is one slice


def _gather(flat: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Concatenation of flat[starts[i] : starts[i] + sizes[i]]."""
    ends = np.cumsum(sizes)
    at = np.arange(ends[-1] if len(ends) else 0, dtype=np.int64)
    return flat[at + np.repeat(starts - (ends - sizes), sizes)]


class Encoder:
    """texts -> ids, equal to ``encode(text, add_special_tokens=False).ids`` of the vocabulary.

    As in the library, the string of a special token in a text becomes that token; with
    ``special=False`` it is ordinary text.  The pool keeps at most ``room`` pieces as compact arrays; when full it starts again from
    the batch at hand.  It is looked up in parts of about ``part`` pieces, as Arrow builds a hash table of all it is given.
    """

    def __init__(self, path: str, room: int = 1_500_000, special: bool = True, part: int = 200_000):
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # tasks are the parallel unit
        self.library = Tokenizer.from_file(path)
        self.library.encode_special_tokens = not special
        self.byte_level = self.library.normalizer is None
        marks = [re.escape(t.content) for t in self.library.get_added_tokens_decoder().values()]
        self.irregular = "|".join([_BYTE_IRREGULAR if self.byte_level else _WORD_IRREGULAR, *marks])
        self.room, self.part = room, part
        self._reset()

    def _reset(self) -> None:
        self.pool, self.flat = [], np.zeros(0, np.uint32)  # parts of the pool, the oldest first
        self.starts, self.sizes = np.zeros(0, np.int64), np.zeros(0, np.int64)

    def _encode(self, texts: list[str], at_once: int = 2000) -> tuple[np.ndarray, np.ndarray]:
        found, sizes = [], []
        for i in range(0, len(texts), at_once):
            ids = [e.ids for e in self.library.encode_batch_fast(texts[i: i + at_once], add_special_tokens=False)]
            sizes.append(np.fromiter(map(len, ids), np.int64, len(ids)))
            found.append(np.fromiter(chain.from_iterable(ids), np.uint32, int(sizes[-1].sum())))
        return (np.concatenate(found), np.concatenate(sizes)) if found else (np.zeros(0, np.uint32), np.zeros(0, np.int64))

    def _places(self, pieces: pa.Array) -> np.ndarray:
        """Pool positions of distinct pieces; unknown ones are encoded and added."""
        out, left, new, base = np.full(len(pieces), -1, np.int64), np.arange(len(pieces)), pieces, 0
        for part in self.pool:
            if not len(left):
                break
            at = pc.index_in(new, value_set=part)
            met = pc.is_valid(at).to_numpy(zero_copy_only=False)
            out[left[met]] = base + at.drop_null().to_numpy(zero_copy_only=False)
            left, new, base = left[~met], new.filter(pc.is_null(at)), base + len(part)
        if not len(left):
            return out
        base = len(self.sizes)
        if base and base + len(new) > self.room:
            self._reset()
            return self._places(pieces)
        flat, sizes = self._encode(new.to_pylist())
        if self.pool and len(self.pool[-1]) < self.part:
            new = pa.concat_arrays([self.pool.pop(), new])
        self.pool.append(new)
        self.starts = np.concatenate((self.starts, len(self.flat) + np.cumsum(sizes) - sizes))
        self.sizes = np.concatenate((self.sizes, sizes))
        self.flat = np.concatenate((self.flat, flat))
        out[left] = base + np.arange(len(left))
        return out

    def encode_arrow(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts one after another, number of ids per text); a null text has none."""
        texts = pc.fill_null(texts.cast(pa.string()), "")
        odd = pc.match_substring_regex(texts, self.irregular).to_numpy(zero_copy_only=False)
        plain = pc.if_else(pa.array(~odd), texts, "")
        if self.byte_level:
            cut = pc.replace_substring(pc.replace_substring(plain, "\n", "\0\n\0"), " ", "\0 ")
            lists = pc.split_pattern(cut, "\0")
        else:
            lists = pc.split_pattern(pc.replace_substring(plain, "\n", " "), " ")
        coded = lists.flatten().dictionary_encode()
        place = self._places(coded.dictionary)[coded.indices.to_numpy(zero_copy_only=False)] if len(coded) else np.zeros(0, np.int64)
        sizes = self.sizes[place]
        ids = _gather(self.flat, self.starts[place], sizes)
        parts = lists.value_lengths().to_numpy(zero_copy_only=False)
        ends = np.concatenate(([0], np.cumsum(sizes)))[np.cumsum(parts)]
        counts = np.diff(np.concatenate(([0], ends))).astype(np.int64)
        if not odd.any():
            return ids, counts
        rows = np.flatnonzero(odd)
        flat, more = self._encode(texts.take(pa.array(rows)).to_pylist(), 64)
        starts = np.cumsum(counts) - counts
        counts[rows], starts[rows] = more, len(ids) + np.cumsum(more) - more
        return _gather(np.concatenate((ids, flat)), starts, counts), counts

    def encode_batch(self, texts: pa.Array | list, at_once: int = 20_000_000) -> list[np.ndarray]:
        """uint32 ids of each text, worked off in slices of about ``at_once`` bytes."""
        texts = texts if isinstance(texts, pa.Array) else pa.array(texts, pa.string())
        size = np.cumsum(pc.fill_null(pc.binary_length(texts.cast(pa.string())), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        out, at = [], 0
        while at < len(texts):
            base = size[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(size, base + at_once, side="right")))
            ids, counts = self.encode_arrow(texts.slice(at, to - at))
            out += np.split(ids, np.cumsum(counts)[:-1])
            at = to
        return out


_encoders: dict[tuple[str, bool], Encoder] = {}


def encoder(path: str, special: bool = True) -> Encoder:
    """One encoder per worker process, vocabulary and handling of special tokens."""
    if (path, special) not in _encoders:
        _encoders[path, special] = Encoder(path, special=special)
    return _encoders[path, special]
