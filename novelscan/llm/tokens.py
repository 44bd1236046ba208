"""Byte-level BPE ids of whole texts at the speed of look-ups.

A byte-level BPE never merges across its pre-tokens, and a pre-token starts wherever white space
follows a character that is not white space. Texts are cut there, each distinct piece is encoded
once by the tokenizers library and kept, and a text's ids are the pieces' ids in order. A piece also
starts at an ASCII punctuation mark after an ASCII letter, which ends every run of letters. Pieces are
found by a 64-bit hash; in every slice each distinct piece is then compared with the kept one byte by
byte and each occurrence by its length, and a text in which any differs is encoded whole. What is kept is bounded and starts anew when full.

The cutting rule holds for pre-tokens of the common byte-level kind. An encoder tries it on probe
texts when it is made; where a vocabulary fails the trial, its texts are encoded whole.
"""

from __future__ import annotations

import ctypes
import gc
import os
from itertools import chain

import numpy as np
import pyarrow as pa

from . import textbytes as tb

KEEP_PIECES = 2_000_000
KEEP_BYTES = 48 << 20

#: Bytes after which a cut is sure: ASCII but white space and controls; the rest is looked at by character.
_SPACE = np.array([b in b" \t\n\v\f\r" for b in range(256)])
_PLAIN = np.array([0x21 <= b < 0x7F for b in range(256)])
_LETTER = np.array([0x41 <= b <= 0x5A or 0x61 <= b <= 0x7A for b in range(256)])
_MARK = np.array([0x21 <= b < 0x7F and not chr(b).isalnum() for b in range(256)])
_LEAD = np.array([0xC3 <= b <= 0xDF for b in range(256)])  # two-byte characters without any white space among them


def vocabulary(name: str = "byte_bpe_50k.json") -> str:
    """Place of a public vocabulary file."""
    from novelscan import _tokenizer_assets

    return _tokenizer_assets.path(name)


#: Texts on which a vocabulary must give the same ids in pieces and whole.
PROBES = (
    "", "a", " a", "a ", "The cat's 2 hats, and 33 more! don't", "x\ty\n\nz  w   v", "one.two,three;four", "(a)[b]{c}<d>", "é è ß ÿ", "é\nß\té",
    "中文 字 中", "12 345 6,789.0", "'s 't 're 've 'm 'll 'd", "MiXeD CaSe WORDS", "tab\t\ttab", "\x1c\x85 q", "naïve café au lait", "😀 emoji 😀😀", "end.\n", "a\rb\r\nc",
    "under_score-dash/slash", "http://a.b/c?d=e&f", "$5 #tag @me %x ^y &z *w", "ÀÉÎ õü\nßß", "\u3000wide\u3000space\u00a0hard")


class PieceEncoder:
    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True  # their strings in a text are ordinary text
        self._clear()
        self.by_piece = True
        ids, first = self.encode(tb.Texts(pa.array(PROBES)), None)
        self.by_piece = all(np.array_equal(ids[first[k] : first[k + 1]], self.encode_whole(t)) for k, t in enumerate(PROBES))

    def _clear(self) -> None:
        self.keys = np.zeros(0, dtype=np.uint64)
        self.slot = np.zeros(0, dtype=np.int64)
        self.text, self.text_at = np.zeros(0, dtype=np.uint8), np.zeros(1, dtype=np.int64)
        self.ids, self.ids_at = np.zeros(0, dtype=np.uint16), np.zeros(1, dtype=np.int64)

    def encode_whole(self, text: str) -> np.ndarray:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, dtype=np.uint32)

    def _pieces(self, texts: tb.Texts) -> tuple[np.ndarray, np.ndarray]:
        """Starts of all pieces in the slice's bytes; the closing line feeds are left out."""
        buf = texts.raw
        space = _SPACE[buf]
        cut = np.zeros(len(buf), dtype=bool)
        cut[1:] = space[1:] & _PLAIN[buf[:-1]]
        cut[2:] |= space[2:] & (buf[1:-1] >= 0x80) & _LEAD[buf[:-2]]
        cut[1:] |= _MARK[buf[1:]] & _LETTER[buf[:-1]]
        cut[texts.offsets[:-1]] = True
        cut[texts.offsets[1:] - 1] = True
        starts = np.flatnonzero(cut)
        ends = np.append(starts[1:], len(buf))
        real = np.ones(len(starts), dtype=bool)
        real[np.searchsorted(starts, texts.offsets[1:] - 1)] = False
        return starts[real], ends[real]

    def _learn(self, texts: tb.Texts, keys: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> None:
        raw = texts.raw
        if len(self.keys) + len(keys) > KEEP_PIECES or len(self.text) > KEEP_BYTES:
            self._clear()
        said = [raw[s:e].tobytes().decode() for s, e in zip(starts.tolist(), ends.tolist())]
        got = [x.ids for x in self.tokenizer.encode_batch_fast(said, add_special_tokens=False)]
        n = len(self.text_at) - 1
        flat = np.array(list(chain.from_iterable(got)), dtype=np.uint32)
        if len(flat) and flat.max() >= 1 << 16 and self.ids.dtype == np.uint16:
            self.ids = self.ids.astype(np.uint32)
        self.ids = np.concatenate([self.ids, flat.astype(self.ids.dtype)])
        self.ids_at = np.concatenate([self.ids_at, self.ids_at[-1] + np.cumsum([len(x) for x in got])])
        lens = ends - starts
        self.text = np.concatenate([self.text, raw[np.arange(int(lens.sum())) + np.repeat(starts - (np.cumsum(lens) - lens), lens)]])
        self.text_at = np.concatenate([self.text_at, self.text_at[-1] + np.cumsum(lens)])
        at = np.searchsorted(self.keys, keys)  # both are sorted
        self.keys, self.slot = np.insert(self.keys, at, keys), np.insert(self.slot, at, n + np.arange(len(keys)))

    def encode(self, texts: tb.Texts, end_id: int | None = 0) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the slice (uint32) and each text's first position (n+1 values); end_id closes every text."""
        ids, first = self._in_pieces(texts) if self.by_piece else self._whole(texts)
        if end_id is not None:
            ids = np.insert(ids, first[1:], np.uint32(end_id))
            first = first + np.arange(texts.n + 1)
        return ids, first

    def _whole(self, texts: tb.Texts) -> tuple[np.ndarray, np.ndarray]:
        said = [texts.raw[texts.offsets[i] : texts.offsets[i + 1] - 1].tobytes().decode() for i in range(texts.n)]
        got = [np.array(x.ids, dtype=np.uint32) for x in self.tokenizer.encode_batch_fast(said, add_special_tokens=False)]
        return np.concatenate([np.zeros(0, np.uint32), *got]), np.concatenate([[0], np.cumsum([len(x) for x in got])]).astype(np.int64)

    def _in_pieces(self, texts: tb.Texts) -> tuple[np.ndarray, np.ndarray]:
        starts, ends = self._pieces(texts)
        h = texts.hashes(starts, ends)
        uniq, rep, back = np.unique(h, return_index=True, return_inverse=True)
        new = tb.member(uniq, self.keys) < 0
        if new.any():
            if len(self.keys) + int(new.sum()) > KEEP_PIECES or len(self.text) > KEEP_BYTES:
                self._clear()
                new[:] = True
            self._learn(texts, uniq[new], starts[rep[new]], ends[rep[new]])
        known = self.slot[tb.member(uniq, self.keys)]
        slot, lens = known[back], ends - starts
        bad = lens != (self.text_at[1:] - self.text_at[:-1])[slot]
        if not bad.any() and len(lens):
            size = lens[rep]
            base = np.cumsum(size) - size
            inside = np.arange(int(size.sum()))
            kept, here = self.text[inside + np.repeat(self.text_at[known] - base, size)], texts.raw[inside + np.repeat(starts[rep] - base, size)]
            if (kept != here).any():
                bad |= np.isin(back, np.searchsorted(np.cumsum(size), np.flatnonzero(kept != here), side="right"))
        count = self.ids_at[slot + 1] - self.ids_at[slot]
        total = np.concatenate([[0], np.cumsum(count)])
        ids = self.ids[np.arange(int(total[-1])) + np.repeat(self.ids_at[slot] - total[:-1], count)].astype(np.uint32)
        first = total[np.searchsorted(starts, texts.offsets)]
        if bad.any():
            parts = [ids[first[i] : first[i + 1]] for i in range(texts.n)]
            for i in np.unique(np.searchsorted(texts.offsets, starts[bad], side="right") - 1).tolist():
                parts[i] = self.encode_whole(texts.raw[texts.offsets[i] : texts.offsets[i + 1] - 1].tobytes().decode())
            ids, first = np.concatenate(parts), np.concatenate([[0], np.cumsum([len(x) for x in parts])])
        return ids, first


_kept: dict[str, PieceEncoder] = {}


def encoder(path: str) -> PieceEncoder:
    """The worker's encoder for a vocabulary; it outlives the task and keeps what it has met."""
    if path not in _kept:
        _kept.clear()
        _kept[path] = PieceEncoder(path)
    return _kept[path]


def forget() -> None:
    """Drops the worker's encoder and gives freed memory back: for tasks of other kinds, in workers that have encoded before."""
    if _kept:
        _kept.clear()
        gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
    if trim:
        trim(0)


def list_array(ids: np.ndarray, first: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(first.astype(np.int32)), pa.array(ids.astype(np.int32)))
