"""Byte-level BPE of a public tokenizer file, fast and exact.

The vocabulary file in ranks form is encoded by ``tiktoken``; results equal those of the ``tokenizers`` library for the
JSON file of the same name (tests compare them).  A blank that follows a non-space always starts a new pre-token, so a
text splits there into stretches that are encoded alone, and a bounded table remembers stretches already seen.
Special strings inside a text become their single id, as the library does by default.
"""

from __future__ import annotations

import base64
import json
import re
import struct

#: A blank preceded by no white space.  Python's white space includes that of the tokenizer's pattern.
_SAFE = re.compile(r"(?<!\s) ")
_UNSAFE = re.compile(r"\s ")


class _Table(dict):
    """Stretch → its ids as little-endian bytes; encodes on a miss, starts anew when full."""

    def __init__(self, encode, encode_piece, lead: str, most: int):
        self.encode, self.encode_piece, self.lead, self.most = encode, encode_piece, lead, most
        self.marks = {m: struct.pack(f"<{len(i)}I", *i) for m in ".,;:!?" for i in [encode(m)]}

    def __missing__(self, key: str) -> bytes:
        if key.isalpha():  # letters alone are one pre-token
            ids = self.encode_piece((self.lead + key).encode())
        elif key[-1:] in self.marks and key[:-1].isalpha():  # a mark after letters is a pre-token of its own
            return self[key[:-1]] + self.marks[key[-1]]
        else:
            ids = self.encode(self.lead + key)
        out = struct.pack(f"<{len(ids)}I", *ids)
        if len(key) <= 64:
            if len(self) >= self.most:
                self.clear()
            self[key] = out
        return out


class ByteBpe:
    def __init__(self, json_path: str, ranks_path: str, pattern: str, remember: int = 250_000):
        import tiktoken

        with open(ranks_path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        with open(json_path, encoding="utf-8") as f:
            special = {t["content"]: t["id"] for t in json.load(f)["added_tokens"]}
        core = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self.first = _Table(core.encode_ordinary, core._core_bpe.encode_single_piece, "", 1000)
        self.rest = _Table(core.encode_ordinary, core._core_bpe.encode_single_piece, " ", remember)
        self.special = {k: struct.pack("<I", v) for k, v in special.items()}
        self.cut = re.compile("(" + "|".join(map(re.escape, sorted(special, key=len, reverse=True))) + ")") if special else None

    def _plain(self, text: str) -> bytes:
        if not text:
            return b""
        parts = _SAFE.split(text) if _UNSAFE.search(text) else text.split(" ")
        return self.first[parts[0]] + b"".join(map(self.rest.__getitem__, parts[1:]))

    def encode(self, text: str | None) -> bytes:
        """The ids of a text, four little-endian bytes each."""
        if not text:
            return b""
        if self.cut is None or not self.cut.search(text):
            return self._plain(text)
        return b"".join(self.special[p] if p in self.special else self._plain(p) for p in self.cut.split(text))


_loaded: dict[str, ByteBpe] = {}


def load(name: str = "byte_bpe_50k") -> ByteBpe:
    """The tokenizer of ``name``.json, one per worker process."""
    if name not in _loaded:
        from canopy import _tokenizer_assets as P

        _loaded[name] = ByteBpe(P.path(f"{name}.json"), P.path(f"{name}.tiktoken"), P.PATTERN)
    return _loaded[name]


def version(name: str = "byte_bpe_50k") -> str:
    """A digest of the tokenizer file: counts of another file are never taken for this one's."""
    import hashlib

    from canopy import _tokenizer_assets as P

    with open(P.path(f"{name}.json"), "rb") as f:
        return hashlib.sha256(f.read()).hexdigest()
