"""Token ids of whole texts by a public vocabulary file, with a word memory in front of the tokenizers library.

The vocabulary splits a normalised text by a pattern and encodes each piece by itself, so pieces can be remembered.
The quick way is taken only for texts whose characters keep the library's normal form, case folding and pattern
classes plain: Latin letters below U+0180 (without U+0130), and printable ASCII without the start of a special token.
Every other text goes through the library whole, as do all texts if the vocabulary file states another normal form,
splitting or kind of special tokens than the quick way knows. Both ways give the library's ids.
"""

from __future__ import annotations

import functools
import json
import os
import re
import struct

import numpy as np
from tokenizers import Tokenizer

#: Appended to each document.
END_ID = 2
#: Pieces remembered by a worker before it starts afresh; a bound on memory only.
CACHE_PIECES = 700_000
_LATIN = "a-zA-ZªµºÀ-ÖØ-öø-įı-ſ"
#: Anything outside of the characters of the quick way.
_ODD = re.compile(f"[^\t\n\r -~¡-¬®-įı-ſ]|<\\|")
#: The same for texts below U+0100: bytes that are not odd.
_LATIN1 = bytes(b for b in range(256) if not _ODD.match(chr(b)))
_PIECE = re.compile(rf"'(?:s|t|re|ve|m|ll|d)|[{_LATIN}]+|[0-9²³¹¼-¾]|[^\s{_LATIN}0-9²³¹¼-¾]+")


# The normal form and the splitting that the quick way stands for, as vocabulary files state them.
_NORMAL = [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]
_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_PARTS = [{"type": "Split", "pattern": {"Regex": _SPLIT}, "behavior": "Removed", "invert": True}, {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False}]


def quick_way(library: Tokenizer) -> bool:
    """Whether the vocabulary splits and spells as the quick way does."""
    told = json.loads(library.to_str())
    plain = (told["normalizer"] or {}).get("normalizers") == _NORMAL and (told["pre_tokenizer"] or {}).get("pretokenizers") == _PARTS
    special = all(t["content"].startswith("<|") for t in told["added_tokens"])
    return plain and special and told["model"]["type"] == "BPE" and not told["model"].get("dropout") and told["post_processor"] is None


def _byte_chars() -> dict[int, str]:
    """Byte-level spelling: bytes that are printable characters of Latin-1 stand for themselves, the others follow from U+0100."""
    plain = [b for b in range(256) if 0x21 <= b <= 0x7E or 0xA1 <= b <= 0xAC or 0xAE <= b <= 0xFF]
    others = [b for b in range(256) if b not in plain]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(others)}


_BYTE_CHARS = _byte_chars()


def _plain(text: str) -> bool:
    """Whether the quick way is open to the text."""
    if "<|" in text:
        return False
    try:
        return not text.encode("latin-1").translate(None, _LATIN1)
    except UnicodeEncodeError:
        return not _ODD.search(text)


class _Pieces(dict):
    """Pieces to the little-endian unsigned 32-bit bytes of their ids, by the library's model alone."""

    def __init__(self, model):
        super().__init__()
        self.model = model

    def __missing__(self, piece: str) -> bytes:
        spelt = piece if piece.isascii() else piece.encode().decode("latin-1").translate(_BYTE_CHARS)
        ids = [t.id for t in self.model.tokenize(spelt)]
        found = self[piece] = struct.pack(f"<{len(ids)}I", *ids)
        return found


class Encoder:
    """Encodes texts, remembering pieces."""

    def __init__(self, path: str, end_id: int = END_ID):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a Spark task has one core
        self.library = Tokenizer.from_file(path)
        self.quick = quick_way(self.library)
        self.known = _Pieces(self.library.model)
        self.end = np.array([end_id], "<u4").tobytes()

    def _whole(self, text: str) -> bytes:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def encode(self, texts: list[str | None]) -> list[bytes]:
        """Of each text (null: empty) the ids and the end id, as bytes."""
        if len(self.known) > CACHE_PIECES:
            self.known.clear()
        of, pieces = self.known.__getitem__, _PIECE.findall
        return [self.end if not text else (b"".join(map(of, pieces(text.lower()))) if self.quick and _plain(text) else self._whole(text)) + self.end for text in texts]


@functools.lru_cache(2)
def encoder(path: str, end_id: int = END_ID) -> Encoder:
    """One a worker process."""
    return Encoder(path, end_id)


def groups(items, chars: int = 1 << 21):
    """Lists of (id, text, ...) tuples of bounded text length, in order; a longer text stands alone."""
    held, size = [], 0
    for item in items:
        held.append(item)
        size += len(item[1] or "")
        if size >= chars:
            yield held
            held, size = [], 0
    if held:
        yield held


def vocabulary_path(name: str = "word_bpe_49k.json") -> str:
    from spectra import _tokenizer_assets

    return _tokenizer_assets.path(name)
