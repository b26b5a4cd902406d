"""Exact tokenization of whole texts by a cache of pieces between white space.

A tokenizer that never lets a token span the end of a word gives, for a whole
text, the ids of its pieces one after another. Each worker encodes a piece that
it sees for the first time with the tokenizers library, many in one call, and
keeps the ids; a text is then a join of byte strings. Tokenizers of any other
shape encode whole texts directly.
"""

from __future__ import annotations

import gc
import json
import re

import numpy as np

from . import common

#: White space as Unicode's property has it (what `\s` means to the tokenizers).
_WS = "\t\n\x0b\x0c\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
_CUTS = re.compile(f"[{_WS}]*[^{_WS}]+|[{_WS}]+")
#: White space in which a cut needs a closer look: two in a row, or any but blank and line break.
_RUNS = ("  ", "\n ", " \n", "\n\n", "\t", "\r", "\x0b", "\x0c")
_RARE = re.compile("[\x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]")
_SIMPLE = re.compile(r" ?\S+\Z")
_GROUP = 1000


def _shape(spec: dict) -> str:
    """`drop`: white space only separates; `lead`: it leads the next piece; else ''."""
    pre, norm = spec.get("pre_tokenizer") or {}, spec.get("normalizer")
    if pre.get("type") == "ByteLevel" and pre.get("use_regex") and not pre.get("add_prefix_space") and norm is None:
        return "lead"
    first = (pre.get("pretokenizers") or [{}])[0]
    steps = [n.get("type") for n in (norm or {}).get("normalizers", [])]
    if first.get("type") == "Split" and first.get("invert") and first.get("behavior") == "Removed" and steps == ["NFC", "Replace", "Lowercase"]:
        pattern = str(first["pattern"].get("Regex", ""))
        if r"[^\s" in pattern and r"\s" not in pattern.replace(r"[^\s", ""):
            return "drop"
    return ""


class PieceEncoder:
    """ids of whole texts as little-endian unsigned 32-bit bytes.

    A text that holds an added token of the tokenizer goes to the library whole, as
    it cuts there. `limit` bounds the
    number of cached pieces (about 200 bytes each); beyond it the cache starts anew.
    repeats: only pieces that were met in texts before are cached, which saves memory
    where most occur once, and encodes the others twice.
    """

    def __init__(self, path: str, limit: int = 1_200_000, repeats: bool = False):
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.shape = _shape(spec)
        self.plain = Tokenizer.from_file(path)
        self.plain.encode_special_tokens = True
        self.whole = Tokenizer.from_file(path)
        added = [t["content"] for t in spec.get("added_tokens") or [] if t.get("content")]
        self.added = re.compile("|".join(map(re.escape, added)), 0 if all(not t.get("normalized") for t in spec.get("added_tokens") or []) else re.IGNORECASE) if added else None
        # a character that all of them have is looked for first
        self.sign = min(set.intersection(*map(set, added)) - set("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ_ "), default="") if added else ""
        self.limit, self.cache = limit, {}
        # by hash: whether a piece was met; one of the same hash is only cached earlier
        self.repeats, self.met = repeats, bytearray(1 << 22 if repeats else 0)
        # what is encoded is new, so the library's own cache of words only costs time
        resize = getattr(self.plain.model, "_resize_cache", None)
        if resize:
            resize(0)
        # a piece that is one token and ends any other: pieces are joined by it to be encoded
        self.mark, self.between = {"lead": ("\n", "\n"), "drop": ("\x01", " \x01 ")}.get(self.shape, ("", ""))
        if self.shape:
            ids = self.plain.encode(self.mark, add_special_tokens=False).ids
            self.mark_id = ids[0]
            if len(ids) != 1:
                self.shape = ""

    def _special(self, text: str) -> bool:
        return self.added is not None and self.sign in text and self.added.search(text) is not None

    def _direct(self, texts: list[str]) -> list[bytes]:
        """Whole texts, as the library gives them."""
        return [np.array(e.ids, dtype="<u4").tobytes() for e in self.whole.encode_batch_fast(texts, add_special_tokens=False)]

    def _pieces(self, pieces: list[str]) -> list[bytes]:
        """Pieces of texts without an added token; lower-cased, one may look like it."""
        return [np.array(e.ids, dtype="<u4").tobytes() for e in self.plain.encode_batch_fast(pieces, add_special_tokens=False)]

    def _prepared(self, text: str) -> str | None:
        """A text whose pieces are what lies between blanks; None: to be encoded
        piece by piece (`_odd`).

        Where white space leads, a piece stands for a blank and itself, or
        without the blank if it begins with NUL.
        """
        if "\x00" in text:
            return None
        if self.shape == "drop":
            try:
                text.encode("latin-1")
                text = text.lower()  # beyond that, cases are the tokenizer's own affair
            except UnicodeEncodeError:
                pass
            return text.replace("\n", " ")
        if any(w in text for w in _RUNS) or not text.isascii() and _RARE.search(text):
            return None
        # a line break alone is a piece, and the word after it has no blank
        return "\x00" + text.replace("\n", " \x00\n \x00")

    def _odd(self, text: str) -> bytes:
        if "\x00" in text or self.shape == "drop":
            return self._direct([text])[0]
        keys = [c[1:] if c[0] == " " else "\x00" + c for c in _CUTS.findall(text)]
        self._learn([k for k in set(keys) if k not in self.cache])
        return b"".join([self.cache[k] for k in keys])

    def _learn(self, keys: list[str]) -> None:
        if self.shape == "lead":
            pieces = [k[1:] if k[:1] == "\x00" else " " + k for k in keys]
        else:
            pieces = keys
        if self.shape == "lead":  # the mark must not meet other white space
            odd = [i for i, p in enumerate(pieces) if not _SIMPLE.match(p)]
        else:
            odd = [i for i, p in enumerate(pieces) if self.mark in p]
        for i, ids in zip(odd, self._pieces([pieces[i] for i in odd]), strict=True):
            self.cache[keys[i]] = ids
        skip = set(odd)
        rest = [i for i in range(len(keys)) if i not in skip] if skip else range(len(keys))
        groups = [rest[i : i + _GROUP] for i in range(0, len(rest), _GROUP)]
        coded = self.plain.encode_batch_fast([self.between.join([pieces[i] for i in g]) for g in groups], add_special_tokens=False)
        for g, e in zip(groups, coded, strict=True):
            ids = np.array(e.ids, dtype="<u4")
            buf, ends = ids.tobytes(), (np.flatnonzero(ids == self.mark_id) * 4).tolist() + [len(ids) * 4]
            at = 0
            for i, end in zip(g, ends, strict=True):
                self.cache[keys[i]] = buf[at:end]
                at = end + 4

    def _drop_first(self, keys: list[str]) -> None:
        met, mask = self.met, len(self.met) - 1
        for k in keys:
            h = hash(k) & mask
            if not met[h]:
                met[h] = 1
                del self.cache[k]

    def encode(self, texts: list[str]) -> list[bytes]:
        special = [i for i, t in enumerate(texts) if self._special(t)]
        if special:
            rest = set(range(len(texts))).difference(special)
            out: list[bytes] = [b""] * len(texts)
            for i, x in zip(special, self._direct([texts[i] for i in special]), strict=True):
                out[i] = x
            for i, x in zip(sorted(rest), self.encode([texts[i] for i in sorted(rest)]) if rest else [], strict=True):
                out[i] = x
            return out
        if not self.shape:
            return self._direct(texts)
        was = gc.isenabled()
        gc.disable()  # the many strings in here hold no cycles
        try:
            return self._encode(texts)
        finally:
            if was:
                gc.enable()

    def _encode(self, texts: list[str]) -> list[bytes]:
        import pyarrow as pa
        import pyarrow.compute as pc

        out = [self._prepared(t) for t in texts]
        odd = [i for i, t in enumerate(out) if t is None]
        # each distinct piece of these texts is looked up once
        parts = pc.split_pattern(pa.array(out, pa.large_string()), " ")
        coded = parts.values.dictionary_encode()
        pieces, at = coded.dictionary.to_pylist(), coded.indices.to_numpy()
        ids = list(map(self.cache.get, pieces))
        gaps = [i for i, x in enumerate(ids) if x is None]
        if gaps:
            self._learn([pieces[i] for i in gaps])
            for i in gaps:
                ids[i] = self.cache[pieces[i]]
            if self.repeats:
                self._drop_first([pieces[i] for i in gaps])
        each = np.frombuffer(b"".join(ids), "<u4")
        size = np.fromiter(map(len, ids), np.int64, len(ids)) // 4
        start = np.cumsum(size) - size
        sizes = size[at]
        ends = np.concatenate([[0], np.cumsum(sizes)])
        kind = np.int32 if max(ends[-1], len(each)) < 1 << 31 else np.int64
        place = np.arange(ends[-1], dtype=kind)
        place += np.repeat((start[at] - ends[:-1]).astype(kind), sizes)
        flat = memoryview(each[place].tobytes())
        bounds = (ends[parts.offsets.to_numpy()] * 4).tolist()
        for i in range(len(out)):
            out[i] = bytes(flat[bounds[i] : bounds[i + 1]])
        for i in odd:
            out[i] = self._odd(texts[i])
        if len(self.cache) > self.limit:
            self.cache.clear()
        return out


_held: dict[str, PieceEncoder] = {}


def encoder(path: str, limit: int = 1_200_000, repeats: bool = False) -> PieceEncoder:
    """The worker process's encoder for a tokenizer file; it keeps one at a time."""
    common.own_memory(f"encoder {path}", _held.clear)
    if path not in _held or _held[path].repeats != repeats:
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        _held[path] = PieceEncoder(path, limit, repeats)
    _held[path].limit = limit
    return _held[path]


def tokenizer_file(name_or_path: str) -> str:
    """A path as it is; else the file of that name among the public tokenizers."""
    if "/" in name_or_path:
        return name_or_path
    from deltafix import _tokenizer_assets

    return _tokenizer_assets.path(name_or_path)
