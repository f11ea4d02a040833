"""Exact token ids at bulk speed: texts are cut only where the tokenizer itself always cuts, pieces are told apart by
hashes of their bytes, and every distinct piece is encoded once by the tokenizers library while it stays in a bounded
table."""

from __future__ import annotations

import os
import re
import unicodedata
from collections.abc import Iterator

import numpy as np

from groupdeal.llm.text_hash import CHUNK, run_hashes, splitmix

#: A blank between two ASCII letters: both tokenizers always part there.
_SAFE = re.compile(r"(?<=[A-Za-z]) (?=[A-Za-z])")
_SPACE, _LINE = 32, 10

#: Bytes of end marks, and of the letters and digits before which they are always cut off.
_MARKS = np.zeros(256, bool)
_MARKS[list(b".,;:!?*#$%&")] = True
_SOLID = np.zeros(256, bool)
_SOLID[list(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789")] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: Second, independent hash of a byte.
_SECOND = np.random.default_rng(21).integers(1, 1 << 63, 256, dtype=np.uint64)


def gather(flat: np.ndarray, lo: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Spans of an array, one after the other."""
    end = np.cumsum(n)
    return flat[np.repeat(lo - (end - n), n) + np.arange(end[-1] if len(end) else 0)]


def byte_letters() -> list[str]:
    """The character that a byte-level vocabulary writes for each byte: printable Latin-1 as it is, the rest in order from 256 on."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    rest = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(rest)) for b in range(256)]


class HashTable:
    """Open-addressing table from pairs of 64-bit hashes to numbers, probed for many keys at once."""

    def __init__(self, bits: int):
        self.mask = np.uint64((1 << bits) - 1)
        self.key, self.check, self.value = (np.zeros(1 << bits, t) for t in (np.uint64, np.uint64, np.int32))

    def find(self, key: np.ndarray, check: np.ndarray) -> np.ndarray:
        """Number of every key, -1 if it is not there; keys are not 0."""
        out, open_ = np.full(len(key), -1, np.int64), np.arange(len(key))
        step = np.uint64(0)
        while len(open_):
            at = ((key[open_] + step) & self.mask).view(np.int64)
            there = self.key[at]
            hit = (there == key[open_]) & (self.check[at] == check[open_])
            out[open_[hit]] = self.value[at[hit]]
            open_ = open_[~hit & (there != 0)]
            step += np.uint64(1)
        return out

    def add(self, key: np.ndarray, check: np.ndarray, value: np.ndarray) -> None:
        """Keys are distinct and not there yet."""
        open_, step = np.arange(len(key)), np.uint64(0)
        while len(open_):
            at = ((key[open_] + step) & self.mask).view(np.int64)
            free = self.key[at] == 0
            self.value[at[free]] = open_[free]
            won = free & (self.value[at] == open_)
            slot, i = at[won], open_[won]
            self.key[slot], self.check[slot], self.value[slot] = key[i], check[i], value[i]
            open_ = open_[~won]
            step += np.uint64(1)


class Encoder:
    """Whole-text encoding with ``tokenizers``; ids as numpy arrays.

    ``blanks='keep'``: byte-level vocabulary whose words carry the blank before them. A single space or line feed
    between two non-blank characters is always a border there, so ``word``, `` word`` and line feeds are pieces.
    ``blanks='drop'``: the tokenizer discards blanks, so pieces are what stands between spaces and line feeds, whatever
    the case of ASCII letters. End marks after an ASCII letter or digit are a piece of their own. A text in which a
    blank touches a cut in any other way is encoded whole (in long texts cut between two ASCII letters only, so that
    memory stays bounded). Strings of special tokens are ordinary text.
    """

    def __init__(self, path: str, blanks: str, limit: int = 900_000, longest: int = 500_000):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True
        self.model = self.tokenizer.model
        self.keep, self.limit, self.longest = blanks == "keep", limit, longest
        self.letters = byte_letters()
        self._reset()

    def _reset(self) -> None:
        self.table = HashTable(max(10, (2 * self.limit).bit_length()))
        self.bad = np.zeros(0, bool)
        self.flat, self.start = np.empty(0, np.uint32), np.zeros(1, np.int64)

    def _ids(self, piece: str) -> list[int]:
        """Ids of one piece. The model alone is asked where normalising and parting leave the piece as it is."""
        body = piece[1:] if self.keep and piece[0] == " " else piece
        if body.isascii():
            plain = body.isalpha()
            text = piece.replace(" ", self.letters[_SPACE]) if self.keep else body.lower()
        else:
            plain = body.isalpha() and (self.keep or (body.islower() and unicodedata.is_normalized("NFC", body)))
            text = "".join(map(self.letters.__getitem__, piece.encode())) if plain else ""
        if plain:
            return [t.id for t in self.model.tokenize(text)]
        return self.tokenizer.encode(piece, add_special_tokens=False).ids

    def _learn(self, key: np.ndarray, check: np.ndarray, pieces: list[str]) -> None:
        """Encode pieces that are not in the table."""
        ids = [self._ids(p) for p in pieces]
        self.table.add(key, check, np.arange(len(self.bad), len(self.bad) + len(ids)))
        self.bad = np.concatenate([self.bad, np.fromiter((not self.safe(p) for p in pieces), bool, len(pieces))])
        self.flat = np.concatenate([self.flat, np.fromiter((i for x in ids for i in x), np.uint32)])
        self.start = np.concatenate([self.start, self.start[-1] + np.cumsum(np.fromiter(map(len, ids), np.int64, len(ids)))])

    def whole(self, text: str) -> np.ndarray:
        cuts, out = [0], []
        while len(text) - cuts[-1] > self.longest:
            m = _SAFE.search(text, cuts[-1] + self.longest)
            if not m:
                break
            cuts.append(m.start())
        for lo, hi in zip(cuts, [*cuts[1:], len(text)], strict=True):
            out.append(np.array(self.tokenizer.encode(text[lo:hi], add_special_tokens=False).ids, np.uint32))
        return np.concatenate(out)

    def cuttable(self, text: str) -> bool:
        """Whether every blank of a text is one that pieces know."""
        if not self.keep:
            return True
        return not ("  " in text or "\n\n" in text or " \n" in text or "\n " in text or text[0].isspace() or text[-1].isspace())

    def _spans(self, raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Start and end of every piece, without the space before it."""
        solid = (raw != _SPACE) & (raw != _LINE)
        edge = np.diff(np.concatenate([[False], solid, [False]]).astype(np.int8))
        start, end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
        # end marks after a letter or digit
        last = np.maximum.accumulate(np.where(_MARKS[raw], -1, np.arange(len(raw))))[end - 1] if len(end) else end
        cut = (last >= start) & (last < end - 1)
        cut[cut] = _SOLID[raw[last[cut]]]
        start, end = np.concatenate([start, last[cut] + 1]), np.concatenate([np.where(cut, last + 1, end), end[cut]])
        if self.keep:
            line = np.flatnonzero(raw == _LINE)
            start, end = np.concatenate([start, line]), np.concatenate([end, line + 1])
        order = np.argsort(start, kind="stable")
        return start[order], end[order]

    def _pieces(self, data: bytes) -> np.ndarray:
        """Numbers of the pieces of some text, learning those that are new; a large part is worked on in steps."""
        raw = np.frombuffer(data, np.uint8)
        start, end = self._spans(raw)
        out, edges = [], [0, *np.flatnonzero(np.diff(start // CHUNK)) + 1, len(start)] if len(start) else [0]
        for lo, hi in zip(edges, edges[1:], strict=False):
            s, e = start[lo:hi], end[lo:hi]
            shown = raw if self.keep else _LOWER[raw[s[0] : e[-1]]]
            base = 0 if self.keep else s[0]
            key, check = run_hashes(shown, s - base, e - base), run_hashes(shown, s - base, e - base, _SECOND)
            spaced = np.zeros(len(s), bool)
            if self.keep:  # a space before it belongs to a piece
                spaced = (s > 0) & (raw[s - 1] == _SPACE)
                key = np.where(spaced, splitmix(key + np.uint64(1)), key)
            key = np.maximum(key, np.uint64(1))
            at = self.table.find(key, check)
            new = np.flatnonzero(at < 0)
            if len(new):
                _, one = np.unique(key[new], return_index=True)
                one = new[one]
                self._learn(key[one], check[one], [data[a - b : z].decode() for a, b, z in zip(s[one].tolist(), spaced[one].tolist(), e[one].tolist(), strict=True)])
                at[new] = self.table.find(key[new], check[new])
            out.append(at)
        return np.concatenate(out) if out else np.empty(0, np.int64), start

    def batch(self, texts: list[str]) -> list[np.ndarray]:
        """Ids of every text."""
        if len(self.bad) > self.limit:
            self._reset()
        whole = [bool(t) and not self.cuttable(t) for t in texts]
        coded = [b"" if w else t.encode() for t, w in zip(texts, whole, strict=True)]
        # texts are parted by a line feed, whose own piece is passed over
        at, start = self._pieces(b"\n".join(coded))
        ends = np.cumsum([len(c) + 1 for c in coded]) - 1
        lo = np.searchsorted(start, np.concatenate([[0], ends[:-1] + 1]))
        hi = np.searchsorted(start, ends)
        out = []
        for i, text in enumerate(texts):
            p = at[lo[i] : hi[i]]
            if whole[i] or (len(p) and (p < 0).any()) or self.bad[p].any():
                out.append(self.whole(text))
            else:
                out.append(gather(self.flat, self.start[p], self.start[p + 1] - self.start[p]))
        return out

    def safe(self, piece: str) -> bool:
        """Whether a piece has no blank at its cuts but the one that belongs there."""
        body = piece[1:] if self.keep and piece[0] == " " else piece
        return piece == "\n" or not body or not (body[0].isspace() or body[-1].isspace()) or not self.keep


_ENCODERS: dict[tuple[str, str], Encoder] = {}


def encoder(path: str, blanks: str) -> Encoder:
    """The worker's encoder, kept from task to task."""
    if (path, blanks) not in _ENCODERS:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        _ENCODERS[path, blanks] = Encoder(path, blanks)
    return _ENCODERS[path, blanks]


def in_batches(texts: list[str | None], most_rows: int = 256, most_chars: int = 2_000_000) -> Iterator[tuple[int, list[str]]]:
    """Runs of texts of bounded size with the index of their first (null: empty)."""
    lo, held, chars = 0, [], 0
    for i, t in enumerate(texts):
        held.append(t or "")
        chars += len(held[-1])
        if len(held) >= most_rows or chars >= most_chars:
            yield lo, held
            lo, held, chars = i + 1, [], 0
    if held:
        yield lo, held


def id_width(vocabulary: int) -> int:
    """Bytes that an id needs."""
    return 2 if vocabulary <= 1 << 16 else 4
