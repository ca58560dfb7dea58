"""Token ids of whole texts, equal to the tokenizers library's, fast on repeated words.

For a lower-casing byte-pair vocabulary with word ends, ids of a text are the
ids of its white-space chunks in a row. Chunks are kept in a table; new ones
are merged together, all words at once, with numpy. Whatever the shortcut does
not cover (special tokens, characters that normalise) goes to the library.
"""

from __future__ import annotations

import json
import os
import sys
import types

import numpy as np

from blockloom.llm.textbytes import slice_prints

MAX_CHUNKS = 600_000
MAX_WORDS = 1_000_000
_SHORT = 60


_SPACE, _LETTER, _DIGIT, _OTHER = range(4)
_KIND = np.full(256, _OTHER, np.uint8)
_KIND[[9, 10, 11, 12, 13, 32]] = _SPACE
_KIND[48:58] = _DIGIT
_KIND[[*range(65, 91), *range(97, 123), 0xC3]] = _LETTER
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: Second bytes after C2 that are letters, numbers, spaces or controls; after C3, the signs for times and division.
_ODD_C2 = np.zeros(256, bool)
_ODD_C2[[*range(0x80, 0xA1), 0xAA, 0xB2, 0xB3, 0xB5, 0xB9, 0xBA, 0xBC, 0xBD, 0xBE]] = True
_ODD_C3 = np.zeros(256, bool)
_ODD_C3[[0x97, 0xB7]] = True
_ODD = np.zeros(256, bool)
_ODD[[*range(0, 9), *range(14, 32), 127, *range(0xC4, 256), 0xC0, 0xC1]] = True
_AFTER_QUOTE = np.zeros(256, bool)
_AFTER_QUOTE[[ord(c) for c in "stmdrvlSTMDRVL"]] = True


def _odd_bytes(buf: np.ndarray) -> np.ndarray:
    """Where a row has what the array path doesn't cut as the library does."""
    odd = _ODD[buf]
    a, b = buf[:-1], buf[1:]
    odd[:-1] |= ((a == 0xC2) & _ODD_C2[b]) | ((a == 0xC3) & _ODD_C3[b]) | ((a == 0x27) & _AFTER_QUOTE[b]) | ((a == 0x3C) & (b == 0x7C))
    return odd


def _lower_latin(buf: np.ndarray) -> np.ndarray:
    low = _LOWER[buf]
    after = np.flatnonzero(buf[:-1] == 0xC3) + 1
    up = after[(buf[after] >= 0x80) & (buf[after] <= 0x9E)]
    low[up] += 32
    return low


def _kinds(low: np.ndarray) -> np.ndarray:
    """The kind of each byte's character; a second byte is what its first is."""
    kind = _KIND[low]
    second = np.flatnonzero((low & 0xC0) == 0x80)
    second = second[second > 0]
    kind[second] = kind[second - 1]
    return kind


def byte_letters() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    extra = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(extra)) for b in range(256)]


class Encoder:
    def __init__(self, path: str):
        import regex

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        self.path, self._library = path, None
        self.size = self.library.get_vocab_size()
        with open(path) as f:
            spec = json.load(f)
        self.chunks: dict[str, bytes] = {}
        self.tokens: dict[str, bytes] = {}
        #: Hashes of words met in encode_flat, a second hash to check them by, and the place of their ids in blob.
        self.keys, self.checks, self.blob = np.empty(0, np.uint64), np.empty(0, np.uint64), np.empty(0, np.uint32)
        self.place = self.width = np.empty(0, np.int64)
        self.simple = regex.compile(r"[\x21-\x7e¡-§©«-®°-±¶·»¿-ÿ]+")
        self.specials = [t["content"] for t in spec["added_tokens"]]
        self.fast = False
        norm = [x["type"] for x in (spec.get("normalizer") or {}).get("normalizers", [])]
        pre = (spec.get("pre_tokenizer") or {}).get("pretokenizers", [])
        if norm == ["NFC", "Replace", "Lowercase"] and [x["type"] for x in pre] == ["Split", "ByteLevel"] and spec["model"].get("end_of_word_suffix") == "</w>":
            self.split = regex.compile(pre[0]["pattern"]["Regex"])
            self._load(spec["model"])
            trial = ["Hello there, it's 2024!! naïve aaaa aaaaaaa banana", "élève's ÄÖÜ ßtraße $$$ ___ 'll", "tionation therethe ththth 1.5%"]
            self.fast = True
            self.fast = all(self.encode([t])[0] == self._slow(t) for t in trial)

            self._library = None  # it is large; texts that need it are few

    @property
    def library(self):
        if self._library is None:
            from tokenizers import Tokenizer

            self._library = Tokenizer.from_file(self.path)
        return self._library

    def _load(self, model: dict) -> None:
        vocab, letters = model["vocab"], byte_letters()
        self.first = np.array([vocab[c] for c in letters], np.int64)
        self.final = np.array([vocab[c + "</w>"] for c in letters], np.int64)
        pairs = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        code = np.array([vocab[a] << 20 | vocab[b] for a, b in pairs], np.int64)
        order = np.argsort(code)
        self.codes, self.ranks = code[order], order.astype(np.int64)
        self.merged = np.array([vocab[a + b] for a, b in pairs], np.int64)[order]

    def _slow(self, text: str) -> bytes:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def encode(self, texts: list[str]) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of each text."""
        out: list[bytes | None] = [None] * len(texts)
        parts, new = {}, set()
        for i, t in enumerate(texts):
            if not self.fast or any(s in t for s in self.specials) or any(c in t for c in "\x1c\x1d\x1e\x1f"):
                out[i] = self._slow(t)
            else:
                parts[i] = p = t.split()
                new.update(p)
        new = [c for c in new if c not in self.chunks]
        if new:
            self._learn(new)
        get = self.chunks.__getitem__
        for i, p in parts.items():
            out[i] = b"".join(map(get, p))
        if len(self.chunks) > MAX_CHUNKS:
            self.chunks.clear()
            self.tokens.clear()
        return out

    def encode_flat(self, buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all rows in a row, offsets of the rows): like encode(), on a byte buffer.

        Rows of ASCII and Latin-1 letters are cut into words, and equal words
        found, by array operations; the others go through encode().
        """
        n = len(offsets) - 1
        plain = np.zeros(n, bool)
        if self.fast and len(buf):
            odd = _odd_bytes(buf)
            upto = np.concatenate([[0], np.cumsum(odd)])
            plain = upto[offsets[1:]] == upto[offsets[:-1]]
        parts: list[np.ndarray | None] = [None] * n
        other = np.flatnonzero(~plain)
        for i in other:
            text = buf[offsets[i] : offsets[i + 1]].tobytes().decode("utf-8", "replace")
            parts[i] = np.frombuffer(self.encode([text])[0], "<u4")
        if not plain.any():
            ids = np.concatenate(parts) if n else np.empty(0, np.uint32)
            return ids, np.concatenate([[0], np.cumsum([len(x) for x in parts])]).astype(np.int64)
        got = self._flat(buf, offsets)
        if got is None:  # two words of one hash: the library's way for all
            parts = [np.frombuffer(self._slow(buf[a:b].tobytes().decode("utf-8", "replace")), "<u4") for a, b in zip(offsets, offsets[1:], strict=False)]
            return np.concatenate(parts), np.concatenate([[0], np.cumsum([len(x) for x in parts])]).astype(np.int64)
        ids, cut = got
        if not len(other):
            return ids, cut
        parts = [ids[cut[i] : cut[i + 1]] if p is None else p for i, p in enumerate(parts)]
        return np.concatenate(parts), np.concatenate([[0], np.cumsum([len(x) for x in parts])]).astype(np.int64)

    def _flat(self, buf, offsets) -> tuple[np.ndarray, np.ndarray] | None:
        low = _lower_latin(buf)
        kind = _kinds(low)
        first = np.zeros(len(low) + 1, bool)
        first[offsets] = True
        first[1:-1] |= kind[1:] != kind[:-1]
        lead = (low & 0xC0) != 0x80
        first[:-1] |= (kind == _DIGIT) & lead
        first = first[:-1] & (kind != _SPACE)
        start = np.flatnonzero(first)
        last = np.append(kind[1:] != kind[:-1], True) | np.append((kind[1:] == _DIGIT), True)
        last[offsets[1:][offsets[1:] > 0] - 1] = True
        end = np.flatnonzero(last & (kind != _SPACE)) + 1
        prints, checks = slice_prints(low, start, end), slice_prints(low, start, end, 1)
        seen, where, back = np.unique(prints, return_index=True, return_inverse=True)
        at = np.minimum(np.searchsorted(self.keys, seen), len(self.keys) - 1)
        new = np.flatnonzero(self.keys[at] != seen) if len(self.keys) else np.arange(len(seen))
        if (checks != checks[where][back]).any() or len(self.keys) and ((self.keys[at] == seen) & (self.checks[at] != checks[where])).any():
            return None
        if len(new):
            raw = low.tobytes()
            got = self._merge([raw[start[i] : end[i]] for i in where[new]])
            fresh = seen[new]
            if len(self.keys) > MAX_WORDS:  # start anew with what this batch needs
                old = np.setdiff1d(np.arange(len(seen)), new)
                blob = [self.blob[self.place[j] : self.place[j] + self.width[j]] for j in at[old]]
                self.keys, self.checks, self.width = seen[old], checks[where][old], self.width[at[old]]
                self.place = np.cumsum(self.width) - self.width
                self.blob = np.concatenate(blob) if blob else np.empty(0, np.uint32)
            width = np.array([len(x) for x in got], np.int64) // 4
            keys = np.concatenate([self.keys, fresh])
            order = np.argsort(keys)
            self.place = np.concatenate([self.place, len(self.blob) + np.cumsum(width) - width])[order]
            self.width = np.concatenate([self.width, width])[order]
            self.blob = np.concatenate([self.blob, np.frombuffer(b"".join(got), "<u4")])
            self.checks = np.concatenate([self.checks, checks[where[new]]])[order]
            self.keys = keys[order]
            at = np.searchsorted(self.keys, seen)
        width, place = self.width[at][back], self.place[at][back]
        upto = np.concatenate([[0], np.cumsum(width)])
        ids = self.blob[np.repeat(place - upto[:-1], width) + np.arange(upto[-1])]
        return ids, upto[np.searchsorted(start, offsets)]

    def _learn(self, chunks: list[str]) -> None:
        plain, cut, new = self.simple.fullmatch, {}, set()
        for c in chunks:
            if len(c) <= _SHORT and plain(c):
                cut[c] = found = self.split.findall(c.lower())
                new.update(x for x in found if x not in self.tokens)
            else:
                self.chunks[c] = self._slow(c)
        if new:
            names = list(new)
            for name, ids in zip(names, self._merge([x.encode() for x in names]), strict=True):
                self.tokens[name] = ids
        for c, found in cut.items():
            self.chunks[c] = self.tokens[found[0]] if len(found) == 1 else b"".join([self.tokens[x] for x in found])

    def _merge(self, tokens: list[bytes]) -> list[bytes]:
        """Byte-pair merges of all tokens together: in each pass every token merges its best pair."""
        none = np.int64(1 << 40)
        lens = np.array([len(t) for t in tokens])
        raw = np.frombuffer(b"".join(tokens), np.uint8)
        sym, owner = self.first[raw], np.repeat(np.arange(len(tokens)), lens)
        ends = np.cumsum(lens) - 1
        sym[ends] = self.final[raw[ends]]
        done_sym, done_owner = [], []
        rank, at = np.full(len(sym), none), np.zeros(len(sym), np.int64)
        look = np.arange(len(sym))
        while len(sym):
            # Only pairs beside the last merges need a new look.
            look = look[look < len(sym) - 1]
            look = look[owner[look] == owner[look + 1]]
            code = sym[look] << 20 | sym[look + 1]
            found = np.minimum(np.searchsorted(self.codes, code), len(self.codes) - 1)
            rank[look] = np.where(self.codes[found] == code, self.ranks[found], none)
            at[look] = found
            starts = np.flatnonzero(np.concatenate([[True], owner[:-1] != owner[1:]]))
            least = np.minimum.reduceat(rank, starts)
            width = np.diff(np.append(starts, len(sym)))
            best = np.repeat(least, width)
            over = best == none
            hit = np.flatnonzero((rank == best) & ~over)
            if len(hit):  # in a run of overlapping pairs every second one merges
                fresh = np.concatenate([[True], np.diff(hit) != 1])
                run = np.arange(len(hit)) - np.maximum.accumulate(np.where(fresh, np.arange(len(hit)), 0))
                hit = hit[run % 2 == 0]
            done_sym.append(sym[over])
            done_owner.append(owner[over])
            sym[hit] = self.merged[at[hit]]
            keep = ~over
            keep[hit + 1] = False
            stale = np.zeros(len(sym), bool)
            stale[hit] = True
            rank[hit] = none
            before = hit[hit > 0] - 1
            stale[before] = True
            rank[before] = np.where(owner[before] == owner[before + 1], none, rank[before])
            before = before[~keep[before]]  # the pair before ends in a symbol that is gone
            before = before[before > 0] - 1
            stale[before] = True
            rank[before] = none
            sym, owner, rank, at, look = sym[keep], owner[keep], rank[keep], at[keep], np.flatnonzero(stale[keep])
        sym, owner = np.concatenate(done_sym), np.concatenate(done_owner)
        order = np.argsort(owner, kind="stable")
        ids, cut = sym[order].astype("<u4").tobytes(), np.searchsorted(owner[order], np.arange(len(tokens) + 1)) * 4
        return [ids[cut[i] : cut[i + 1]] for i in range(len(tokens))]


def encoder(path: str) -> Encoder:
    """This process's encoder for path; kept over tasks."""
    held = sys.modules.setdefault("_blockloom_encoders", types.ModuleType("_blockloom_encoders"))
    if not hasattr(held, "by_path"):
        held.by_path = {}
    if path not in held.by_path:
        held.by_path[path] = Encoder(path)
    return held.by_path[path]


def vocabulary(name: str = "word_bpe_49k.json") -> str:
    """Where the public vocabulary files lie on this machine."""
    from blockloom import _tokenizer_assets

    return _tokenizer_assets.path(name)
