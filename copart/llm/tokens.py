"""Subword ids of a public byte-level vocabulary for columns of texts.

The merge rules work inside the pieces of the vocabulary's own pattern. A piece never reaches over a space that
stands between two characters which aren't white space, so texts are cut there; the distinct parts of a few
megabytes are looked up in a bounded table by 64-bit hash, the rest are encoded in one call. The strings of the
vocabulary's added tokens are ids of their own, and what stands between them is encoded by itself.
"""

from __future__ import annotations

import base64
import importlib
import json
import os
import re
import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from copart.llm.common import CHUNK_BYTES, pieces, words_of

#: Parts that one worker keeps (about 50 bytes each), and text that is encoded at once.
KEPT_PARTS, ENCODE_BYTES = 300_000, 3 * CHUNK_BYTES
_WHITE = np.zeros(256, dtype=bool)
_WHITE[[*range(9, 14), *range(28, 33)]] = True
_ONLY_SPACE = np.zeros(256, dtype=bool)
_ONLY_SPACE[32] = True
_AS_IS = np.arange(256, dtype=np.uint8)
_HEAD = np.uint64(0xA24BAED4963EE407)


def vocabulary_path(name: str = "byte_bpe_50k.tiktoken") -> str:
    return importlib.import_module("copart._tokenizer_assets").path(name)


def _after_white(data: np.ndarray) -> np.ndarray:
    """Where spaces follow white space, or a character that starts with the bytes of white space outside ASCII."""
    at = np.flatnonzero(data == 32)
    at = at[at > 0]
    last = data[at - 1]
    far = last >= 0x80
    two = data[at - 2]
    three = data[np.maximum(at - 3, 0)]
    wide = (two == 0xC2) & ((last == 0x85) | (last == 0xA0)) | (three >= 0xE1) & (three <= 0xE3) & ((two == 0x9A) | (two == 0x80) | (two == 0x81))
    return at[_WHITE[last] | far & wide]


def added_tokens(path: str) -> dict[str, int]:
    """Strings and ids that the vocabulary's tokenizer file, beside its ranks, adds to them."""
    whole = os.path.splitext(path)[0] + ".json"
    if not os.path.exists(whole):
        return {}
    with open(whole, encoding="utf-8") as f:
        return {t["content"]: t["id"] for t in json.load(f)["added_tokens"]}


class Encoder:
    """The same ids as the vocabulary's own tokenizer, which adds none but finds added tokens in the text."""

    def __init__(self, path: str | None = None):
        import tiktoken

        path = path or vocabulary_path()
        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        pattern = importlib.import_module("copart._tokenizer_assets").PATTERN
        self.plain = tiktoken.Encoding("words", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}).encode_ordinary
        self.added = added_tokens(path)
        self.cuts = re.compile("|".join(map(re.escape, sorted(self.added, key=len, reverse=True)))) if self.added else None
        self.size = max([*ranks.values(), *self.added.values()]) + 1
        self.opens = np.zeros(self.size, bool)
        for k, v in ranks.items():
            self.opens[v] = k[:1] == b" "
        self.keys, self.begin, self.flat = np.zeros(0, np.uint64), np.zeros(1, np.int64), np.zeros(0, np.uint32)

    def one(self, text: str) -> np.ndarray:
        out, at = [], 0
        for m in self.cuts.finditer(text) if self.cuts else ():
            out += self.plain(text[at : m.start()])
            out.append(self.added[m[0]])
            at = m.end()
        return np.array(out + self.plain(text[at:] if at else text), np.uint32)

    def _ordinary(self, text: str) -> np.ndarray:
        return np.array(self.plain(text), np.uint32)

    def column(self, texts: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
        """(first row, past the last row, ids of these rows, row offsets into the ids); null counts as empty."""
        for at, to, data, offsets in pieces(texts, ENCODE_BYTES):
            yield (at, to, *self._piece(data, offsets))

    def _piece(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        rows = len(offsets) - 1
        raw = data.tobytes()
        odd = np.zeros(rows, bool)  # a run of white space could reach over a cut
        odd[np.searchsorted(offsets, _after_white(data), "right") - 1] = True
        full = offsets[1:] > offsets[:-1]
        odd[full] |= data[offsets[1:][full] - 1] == 32
        for token in self.added:
            at = raw.find(token.encode())
            while at >= 0:
                row = int(np.searchsorted(offsets, at, "right")) - 1
                odd[row] = True
                at = raw.find(token.encode(), int(offsets[row + 1]))
        hashes, first, begin, end = [], [0], [], []
        step, r = CHUNK_BYTES // 4, 0
        while r < rows:  # hashing takes some 50 bytes a byte
            s = max(r + 1, int(np.searchsorted(offsets, offsets[r] + step, "right")) - 1)
            h, f, b, e = words_of(data[offsets[r] : offsets[s]], offsets[r : s + 1] - offsets[r], _ONLY_SPACE, _AS_IS)
            hashes.append(h)
            begin.append(b + offsets[r])
            end.append(e + offsets[r])
            first.extend((f[1:] + first[-1]).tolist())
            r = s
        hashes, begin, end, first = np.concatenate(hashes), np.concatenate(begin), np.concatenate(end), np.array(first)
        heads = np.zeros(len(hashes), bool)
        at = offsets[:-1][full]
        heads[first[:-1][full][data[at] != 32]] = True
        hashes[heads] ^= _HEAD
        distinct, example, codes = np.unique(hashes, return_index=True, return_inverse=True)
        lengths, starts, flat = self._look_up(distinct, example, raw, begin, end, heads)
        n = lengths[codes]
        total = np.append(0, np.cumsum(n))
        ids = flat[np.repeat(starts[codes] - total[:-1], n) + np.arange(total[-1])]
        out = total[first]
        if odd.any():
            parts = [self.one(raw[offsets[i] : offsets[i + 1]].decode()) if odd[i] else ids[out[i] : out[i + 1]] for i in range(rows)]
            ids, out = np.concatenate(parts), np.append(0, np.cumsum([len(x) for x in parts]))
        return ids, out

    def _look_up(self, distinct, example, raw, begin, end, heads):
        """Lengths and starts of the ids of each distinct part, and the ids that the starts point into."""
        at = np.searchsorted(self.keys, distinct)
        at[at == len(self.keys)] = 0
        known = self.keys[at] == distinct if len(self.keys) else np.zeros(len(distinct), bool)
        new = np.flatnonzero(~known)
        lengths = np.zeros(len(distinct), np.int64)
        starts = np.zeros(len(distinct), np.int64)
        lengths[known] = (self.begin[1:] - self.begin[:-1])[at[known]] if known.any() else 0
        starts[known] = self.begin[at[known]]
        inner = new[~heads[example[new]]]
        fresh, size = [], len(self.flat)
        if len(inner):
            ids = self._ordinary(" " + b" ".join([raw[begin[i] : end[i]] for i in example[inner].tolist()]).decode())
            where = np.flatnonzero(self.opens[ids])
            starts[inner] = size + where
            lengths[inner] = np.diff(np.append(where, len(ids)))
            fresh.append(ids)
            size += len(ids)
        for i in new[heads[example[new]]].tolist():
            ids = self._ordinary(raw[begin[example[i]] : end[example[i]]].decode())
            starts[i], lengths[i] = size, len(ids)
            fresh.append(ids)
            size += len(ids)
        flat = np.concatenate([self.flat, *fresh]) if fresh else self.flat
        if len(self.keys) + len(new) > KEPT_PARTS:
            self.keys, self.begin, self.flat = np.zeros(0, np.uint64), np.zeros(1, np.int64), np.zeros(0, np.uint32)
        if len(new):
            keys = np.concatenate([self.keys, distinct[new]])
            was = np.concatenate([self.begin[:-1], starts[new]])
            n = np.concatenate([np.diff(self.begin), lengths[new]])
            order = np.argsort(keys, kind="stable")  # two sorted runs
            n = n[order]
            self.keys, self.begin = keys[order], np.append(0, np.cumsum(n))
            self.flat = flat[np.repeat(was[order] - self.begin[:-1], n) + np.arange(self.begin[-1])]
        return lengths, starts, flat


def encoder(path: str | None = None) -> Encoder:
    """One encoder for each vocabulary and Python process."""
    kept = sys.modules[__name__].__dict__.setdefault("_kept", {})
    if path not in kept:
        kept[path] = Encoder(path)
    return kept[path]
