"""Token ids of whole texts by the ``tokenizers`` library, with a bounded cache.

The tokenizer used here drops white space, and no token spans it, so a text's ids
are those of its blank-separated chunks in order.  Chunks are found by 64-bit hashes
of their bytes (A-Z as a-z, as the tokenizer lower-cases) for a whole batch at once;
each different chunk is encoded by the library once, and its bytes and ids are kept
in flat arrays, some 50 bytes a chunk.  Every occurrence is compared with the kept
bytes; a text with a chunk that differs from the one kept under its hash, a text that
holds the string of an added token, and any text of a tokenizer with other steps is
encoded by the library as it stands.  Chunks of more than ``LONG_WORD`` bytes are
encoded anew in each batch.  Ids are handled as little-endian 32-bit integers.
"""

from __future__ import annotations

import json
import os
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
from tokenizers import Tokenizer

from linrec.llm.textops import LONG_WORD, LOWER, NOT_SPACE, buffer_of, lanes, padded, words

#: Chunks and bytes of chunks that a worker keeps; a full cache is emptied.
CHUNKS, CHUNK_BYTES = 1_500_000, 48 << 20
_open: dict[str, "Encoder"] = {}


class Encoder:
    """Encodes texts as bytes of little-endian unsigned 32-bit ids."""

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        self.library = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.added = [t["content"].encode() for t in spec["added_tokens"]]
        self.pattern = self._split_pattern(spec)
        self.ends = np.zeros(self.library.get_vocab_size() + 1, bool)
        if suffix := spec["model"].get("end_of_word_suffix"):
            for token, i in spec["model"]["vocab"].items():
                self.ends[i] = token.endswith(suffix)
        self._empty()

    def _empty(self) -> None:
        self.keys, self.at, self.n = np.zeros(0, np.uint64), np.zeros(0, np.int32), np.zeros(0, np.int16)
        self.flat, self.filled = np.zeros(1 << 20, np.uint32), 0
        # the bytes of each chunk: their number, and where their lanes are
        self.size, self.lane_at = np.zeros(0, np.int16), np.zeros(0, np.int32)
        self.lanes, self.lanes_filled = np.zeros(1 << 18, np.uint64), 0

    @staticmethod
    def _split_pattern(spec: dict):
        """The split pattern of a file whose steps allow chunks, else None: Unicode composition, blanks, lower case; then split; then word ends."""
        steps = [n["type"] for n in (spec["normalizer"] or {}).get("normalizers", [])]
        first = ((spec["pre_tokenizer"] or {}).get("pretokenizers") or [{}])[0]
        plain = spec["post_processor"] is None or spec["post_processor"].get("type") in ("RobertaProcessing", "TemplateProcessing", "ByteLevel")
        if steps == ["NFC", "Replace", "Lowercase"] and first.get("behavior") == "Removed" and first.get("invert") and plain and spec["model"].get("end_of_word_suffix"):
            return regex.compile(first["pattern"]["Regex"])
        return None

    def library_ids(self, texts: list[str]) -> list[np.ndarray]:
        return [np.asarray(e.ids, np.uint32) for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def _chunk_ids(self, chunks: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(number of ids of each chunk, where they start, all ids): pieces of chunks of plain Latin characters go to the library many in one call.

        A piece's last id, and no other, ends a word.
        """
        plain = np.fromiter((c.isascii() or max(c) < "\u0130" for c in chunks), bool, len(chunks))
        n, at, runs, filled = np.zeros(len(chunks), np.int32), np.zeros(len(chunks), np.int64), [np.zeros(0, np.uint32)], 0
        for where, is_plain in ((np.flatnonzero(plain), True), (np.flatnonzero(~plain), False)):
            for k in range(0, len(where), 4096):
                some = where[k : k + 4096]
                group = [chunks[i] for i in some.tolist()]
                ids, edges = self._joined_ids(group) if is_plain else self._separate_ids(group)
                n[some], at[some] = np.diff(edges), filled + edges[:-1]
                runs.append(ids)
                filled += len(ids)
        return n, at, np.concatenate(runs)

    def _joined_ids(self, chunks: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids, edges between the chunks' ids) of chunks of plain Latin characters."""
        pieces = [[c.lower()] if c.isalpha() else self.pattern.findall(c.lower()) for c in chunks]
        ids = self.library_ids([" ".join(chain.from_iterable(pieces))])[0]
        cut = np.append(0, np.flatnonzero(self.ends[ids]) + 1)
        last = np.append(0, np.cumsum([len(p) for p in pieces]))
        if len(cut) != last[-1] + 1 or cut[-1] != len(ids):  # no library does this; the plain way is right in any case
            return self._separate_ids(chunks)
        return ids, cut[last]

    def _separate_ids(self, chunks: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids, edges between the chunks' ids), each chunk encoded as it stands."""
        ids = self.library_ids(chunks)
        return np.concatenate(ids), np.append(0, np.cumsum([len(x) for x in ids]))

    def _learn(self, hashes: np.ndarray, chunks: list[str], low: np.ndarray, first: np.ndarray, size: np.ndarray) -> None:
        """Adds chunks with ascending hashes, none of which is known; ``low``, ``first`` and ``size`` say where their lower-cased bytes are."""
        n, at, ids = self._chunk_ids(chunks)
        self.flat = _room(self.flat, self.filled, len(ids))
        self.flat[self.filled : self.filled + len(ids)] = ids
        place = np.searchsorted(self.keys, hashes)
        self.keys = np.insert(self.keys, place, hashes)
        self.at = np.insert(self.at, place, self.filled + at)
        self.n = np.insert(self.n, place, n)
        self.filled += len(ids)
        count = (size + 7) // 8
        start = self.lanes_filled + np.cumsum(count) - count
        self.lanes = _room(self.lanes, self.lanes_filled, int(count.sum()))
        for j, (on, lane) in enumerate(lanes(low, first, size)):
            self.lanes[start[on] + j] = lane
        self.size = np.insert(self.size, place, size)
        self.lane_at = np.insert(self.lane_at, place, start)
        self.lanes_filled += int(count.sum())

    def _same(self, k: np.ndarray, low: np.ndarray, first: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Whether occurrences have the bytes of the chunks ``k`` that are kept under their hashes."""
        same = self.size[k] == size
        at = self.lane_at[k]
        for j, (on, lane) in enumerate(lanes(low, first, np.where(same, size, 0))):
            same[on] &= self.lanes[at[on] + j] == lane
        return same

    def encode(self, text: pa.Array) -> list[bytes]:
        """Ids of each text; a null counts as empty."""
        if self.pattern is None:
            return [i.astype("<u4").tobytes() for i in self.library_ids([t or "" for t in text.to_pylist()])]
        data, offsets = buffer_of(text)
        at, h, first, last = words(data, offsets, NOT_SPACE)
        size = last - first
        brief = size <= LONG_WORD
        low = padded(LOWER[data])
        raw = data.tobytes()
        unique, where, back = np.unique(h, return_index=True, return_inverse=True)
        cached = brief[where]

        def unknown() -> np.ndarray:
            k = np.minimum(np.searchsorted(self.keys, unique), max(0, len(self.keys) - 1))
            return np.flatnonzero(cached & (self.keys[k] != unique)) if len(self.keys) else np.flatnonzero(cached)

        new = unknown()
        if len(self.keys) and (len(self.keys) + len(new) > CHUNKS or 8 * self.lanes_filled > CHUNK_BYTES):
            self._empty()
            new = unknown()
        for at_ in range(0, len(new), 1 << 14):
            some = new[at_ : at_ + (1 << 14)]
            a, b = first[where[some]], last[where[some]]
            self._learn(unique[some], [raw[x:y].decode() for x, y in zip(a.tolist(), b.tolist())], low, a, b - a)
        k = np.minimum(np.searchsorted(self.keys, unique), max(0, len(self.keys) - 1))[back]
        n, source, flat = np.zeros(len(h), np.int64), np.zeros(len(h), np.int64), self.flat
        if len(self.keys):
            n, source = np.where(brief, self.n[k], 0).astype(np.int64), self.at[k].astype(np.int64)
        long = np.flatnonzero(~brief)
        if len(long):
            ids = self.library_ids([raw[first[i] : last[i]].decode() for i in long])
            n[long] = [len(x) for x in ids]
            source[long] = len(flat) + np.cumsum(n[long]) - n[long]
            flat = np.concatenate([flat, *ids])
        wrong = brief & ~self._same(k, low, first, np.where(brief, size, 0)) if len(self.keys) else np.zeros(len(h), bool)
        ends = np.cumsum(n)
        total = int(ends[-1]) if len(ends) else 0
        ids = flat[np.arange(total) + np.repeat(source - (ends - n), n)].astype("<u4", copy=False).tobytes()
        cuts = (4 * np.append(0, ends)[at]).tolist()
        out = [ids[a:b] for a, b in zip(cuts[:-1], cuts[1:])]
        whole = set((np.searchsorted(at, np.flatnonzero(wrong), "right") - 1).tolist())
        if any(a in raw for a in self.added):
            whole |= {i for i in range(len(text)) if any(a in raw[offsets[i] : offsets[i + 1]] for a in self.added)}
        for i in whole:
            out[i] = self.library_ids([text[i].as_py()])[0].astype("<u4").tobytes()
        return out


def _room(flat: np.ndarray, filled: int, more: int) -> np.ndarray:
    """``flat``, or a longer copy of it, with room for ``more`` values."""
    if filled + more <= len(flat):
        return flat
    out = np.zeros(filled + more + max(more, len(flat) // 4), flat.dtype)
    out[:filled] = flat[:filled]
    return out


def encoder(path: str) -> Encoder:
    """The worker's encoder for a tokenizer file."""
    if path not in _open:
        _open[path] = Encoder(path)
    return _open[path]


def id_lists(ids: list[bytes]) -> pa.ListArray:
    """An Arrow list of 32-bit integers for each run of ids."""
    ends = np.cumsum([0, *(len(b) >> 2 for b in ids)])
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.frombuffer(b"".join(ids), "<i4")))


def id_bytes(lists: pa.ListArray) -> list[bytes]:
    """The bytes of each list's ids."""
    values = np.asarray(lists.values).astype("<u4", copy=False)
    off = np.asarray(lists.offsets)
    return [values[a:b].tobytes() for a, b in zip(off[:-1], off[1:])]
