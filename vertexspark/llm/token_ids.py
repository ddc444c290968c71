"""Token ids of a public byte-level BPE vocabulary, cached by word.

A byte-level BPE of this family never joins a non-space with a white-space
character that follows it, so a text can be cut before every space or line end
that stands between two non-spaces and the parts encoded one by one.  Their ids
are kept in a bounded cache; texts with runs of white space or with white space
of other kinds are encoded as a whole.  Added tokens of the vocabulary that a text
spells out become their ids and cut the text, as in the ``tokenizers`` library.
"""

from __future__ import annotations

import json
import re
import sys
from array import array

CACHE_WORDS = 350_000  # of a worker; the cache is emptied when full
_SWAP = sys.byteorder == "big"
_RUNS = ("  ", "\n\n", " \n", "\n ")
_OTHER_WHITE = tuple(c for c in map(chr, range(0x3001)) if c.isspace() and c not in " \n")


def _byte_of() -> dict[str, int]:
    """Printable stand-ins of the 256 bytes in byte-level vocabularies, by their public rule."""
    plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b]
    other = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(other)}


class WordBpe:
    """``encode(text)``: the ids as little-endian unsigned 32-bit bytes."""

    def __init__(self, path: str):
        from vertexspark import _tokenizer_assets
        import tiktoken

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        added = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        special = set(added.values())
        # longest first, as one may begin another
        self._added = re.compile("|".join(map(re.escape, sorted(added, key=len, reverse=True)))) if added else None
        self._added_ids = {t: k.to_bytes(4, "little") for t, k in added.items()}
        back = _byte_of()
        ranks = {bytes(back[c] for c in token): k for token, k in spec["model"]["vocab"].items() if k not in special}
        self._bpe = tiktoken.Encoding("words", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self._known: dict[str, bytes] = {}

    def _raw(self, text: str) -> bytes:
        ids = array("I", self._bpe.encode_ordinary(text))
        if _SWAP:
            ids.byteswap()
        return ids.tobytes()

    def encode(self, text: str) -> bytes:
        if not any(t in text for t in self._added_ids):
            return self._plain(text)
        out, done = [], 0
        for m in self._added.finditer(text):
            out += [self._plain(text[done : m.start()]), self._added_ids[m[0]]]
            done = m.end()
        return b"".join([*out, self._plain(text[done:])])

    def _plain(self, text: str) -> bytes:
        if not text:
            return b""
        if text[0] in " \n" or text[-1] in " \n" or any(x in text for x in _RUNS) or any(c in text for c in _OTHER_WHITE):
            return self._raw(text)
        first, *rest = text.replace("\n", " \n").split(" ")
        known = self._known
        try:
            return self._raw(first) + b"".join([known[w] for w in rest])
        except KeyError:
            if len(known) > CACHE_WORDS:
                known.clear()
            for w in rest:
                if w not in known:
                    known[w] = self._raw(w if w[0] == "\n" else " " + w)
            return self._raw(first) + b"".join([known[w] for w in rest])


_loaded: dict[str, WordBpe] = {}


def encoder(path: str) -> WordBpe:
    """One encoder per worker process and vocabulary."""
    if path not in _loaded:
        _loaded[path] = WordBpe(path)
    return _loaded[path]
