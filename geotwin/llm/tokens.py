"""Text to token ids with the `tokenizers` library, fast on natural text: words are encoded once a worker.

A tokenizer whose JSON says that white space is dropped between words encodes each white-space-free piece on its
own, so ids of pieces are kept in a bounded dictionary. Only pieces that are new go to the library. Any other
tokenizer, and any piece that holds the text of a special token, goes to the library as it is.
"""
from __future__ import annotations

import functools
import json
import os
import re

import numpy as np

#: Pieces a worker keeps; on overflow the dictionary starts anew.
CACHE_PIECES = 600_000
#: Characters of whole texts a worker keeps with their ids, so that copies are encoded once.
CACHE_TEXTS = 6_000_000
#: What the same vocabulary needs for words of lower-case letters between spaces: no normaliser, no pattern, no special tokens.
_LOWER_WORDS = {"normalizer": None, "pre_tokenizer": {"type": "WhitespaceSplit"}, "post_processor": None, "added_tokens": []}


def _byte_letters() -> dict[int, str]:
    """Latin-1 letters as such vocabularies spell them: a character for each UTF-8 byte, bytes that don't print from U+0100 on."""
    prints = [b for b in range(256) if 33 <= b < 127 or (161 <= b and b != 173)]
    spelt = dict(zip(prints, map(chr, prints))) | {b: chr(256 + k) for k, b in enumerate(sorted({*range(256)} - {*prints}))}
    return {c: "".join(spelt[b] for b in chr(c).encode()) for c in range(0xC0, 0x100)}


_SPELT = _byte_letters()
_CORE = re.compile(r"[a-zß-öø-ÿ]+")
#: Bytes of printable ASCII, plain white space and Latin-1 letters.
_LATIN = bytes([9, 10, 13, *range(32, 127), *(c for c in range(0xC0, 0x100) if c not in (0xD7, 0xF7))])
#: Every ASCII mark as an exclamation mark.
_AS_MARK = bytes(33 if 33 <= c < 127 and not chr(c).isalnum() else c for c in range(256))
#: The pattern of such a tokenizer for lower-cased text without foreign characters.
_PARTS = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^\t\n\r a-z0-9ß-öø-ÿ]+")
#: What lies between plain white space, for any other text.
_RUN = re.compile(r"[^ \t-\r]+")
_MARKS = '.,!?;:"()-'


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from geotwin import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Encoder:
    """encode(text) -> the ids as little-endian unsigned 32-bit bytes; equal to the library's add_special_tokens=False."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            text = f.read()
        self.library = Tokenizer.from_str(text)
        spec = json.loads(text)
        self.special = [t["content"] for t in spec.get("added_tokens") or []]
        end = (spec["model"].get("end_of_word_suffix") or "") if spec["model"]["type"] == "BPE" else ""
        self.texts: dict[str, bytes] = {}
        self.kept = 0
        self.by_piece = bool(end) and _drops_space(spec)
        if self.by_piece:
            size = max(spec["model"]["vocab"].values()) + 1
            self.ends = np.zeros(max(size, self.library.get_vocab_size()), bool)
            self.ends[[i for t, i in spec["model"]["vocab"].items() if t.endswith(end)]] = True
            self.lower = Tokenizer.from_str(json.dumps(spec | _LOWER_WORDS))
            self.pieces: dict[str, bytes] = {"": b""}
            self.older: dict[str, bytes] = {}

    def encode(self, text: str) -> bytes:
        return self.encode_many([text])[0]

    def encode_many(self, texts: list[str]) -> list[bytes]:
        """The ids of each text; texts that were met lately, in this call or before, are not encoded again."""
        new = [t for t in dict.fromkeys(texts) if t not in self.texts]
        found = dict(zip(new, self._encode_new(new)))
        out = [found[t] if t in found else self.texts[t] for t in texts]
        if self.kept > CACHE_TEXTS:
            self.texts, self.kept = {}, 0
        for t in new:
            if len(t) * 60 < CACHE_TEXTS:
                self.texts[t] = found[t]
                self.kept += len(t)
        return out

    def _encode_new(self, texts: list[str]) -> list[bytes]:
        if not self.by_piece:
            return list(map(self._library, texts))
        if len(self.pieces) > CACHE_PIECES // 2:  # what was used since the last turn-over stays
            self.older, self.pieces = self.pieces, {"": b""}
        out, later, new, get = [], [], set(), self.pieces.get
        for text in texts:
            if any(s in text for s in self.special):
                out.append(self._library(text))
                continue
            parts = _parts(text)
            ids = list(map(get, parts))
            if None in ids:
                gaps = [k for k, i in enumerate(ids) if i is None]
                new.update([parts[k] for k in gaps])
                later.append((len(out), ids, gaps, [parts[k] for k in gaps]))
                out.append(b"")
            else:
                out.append(b"".join(ids))
        if new:
            self._learn(new)
            found = self.pieces.__getitem__
            for at, ids, gaps, parts in later:
                for k, i in zip(gaps, map(found, parts)):
                    ids[k] = i
                out[at] = b"".join(ids)
        return out

    def _library(self, text: str) -> bytes:
        return np.array(self.library.encode_batch_fast([text], add_special_tokens=False)[0].ids, np.uint32).tobytes()

    def _learn(self, new: set[str]) -> None:
        """Ids of new pieces; words of lower-case letters go to the library in one call, split by their ends."""
        pieces, older = self.pieces, self.older
        if older:
            again = new & older.keys()
            pieces.update(zip(again, map(older.__getitem__, again)))
            new -= again
        words = list(filter(_CORE.fullmatch, new))
        other = list(new.difference(words))
        for w, e in zip(other, self.library.encode_batch_fast(other, add_special_tokens=False)):
            pieces[w] = np.array(e.ids, np.uint32).tobytes()
        if not words:
            return
        ids = np.array(self.lower.encode_batch_fast([" ".join(words).translate(_SPELT)], add_special_tokens=False)[0].ids, np.uint32)
        cut = (4 * (np.flatnonzero(self.ends[ids]) + 1)).tolist()
        if len(cut) != len(words) or cut[-1] != 4 * len(ids):
            pieces.update((w, self._library(w)) for w in words)
            return
        raw, at = ids.tobytes(), 0
        for w, to in zip(words, cut):
            pieces[w] = raw[at:to]
            at = to


def _parts(text: str) -> list[str]:
    """Pieces of a text whose ids, one after the other, are the text's ids: of Latin text words, digits and marks, else runs without white space."""
    try:
        raw = text.encode("latin-1")
    except UnicodeEncodeError:
        return _RUN.findall(text)
    if raw.translate(None, _LATIN):
        return _RUN.findall(text)
    text = text.lower()
    if b"'" in raw or b"!!" in raw.translate(_AS_MARK):  # marks that can't be set apart one by one
        return _PARTS.findall(text)
    for mark in _MARKS:
        if mark in text:
            text = text.replace(mark, f" {mark} ")
    return text.split()


def _drops_space(spec: dict) -> bool:
    """Whether white space always ends a word and leaves no token: a split that removes all between letters, digits and marks."""
    steps = lambda x, k: (x.get(k) or [x]) if x else []
    split = [s for s in steps(spec.get("pre_tokenizer"), "pretokenizers") if s.get("type") == "Split"]
    norm = {n.get("type") for n in steps(spec.get("normalizer"), "normalizers")}
    return bool(split) and split[0].get("behavior") == "Removed" and split[0].get("invert") is True and r"[^\s\p{L}\p{N}]+" in split[0]["pattern"].get("Regex", "") and norm <= {"NFC", "Replace", "Lowercase"} and "Lowercase" in norm


@functools.lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    return Encoder(path)
