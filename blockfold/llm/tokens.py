"""Byte-level BPE encoding with a public vocabulary file.

The vocabulary is read from the path given, on the driver, and sent to the executors as
one broadcast (its size is checked), so no executor needs the file.  Merging runs in the
compiled ``tiktoken`` core on ranks taken from that same vocabulary: a token's rank is its
id, as in any byte-level BPE whose ids follow the order of its merges.

Texts of any length and content are encoded whole.  The core's pattern matcher recurses over
white space and would overflow its stack on a million blanks, so runs of ``LONG_RUN`` and
more are cut out first, at the bounds that the pattern itself sets: the run without its last
character is one piece (the whole run at the end), and it is merged without the matcher.
"""

from __future__ import annotations

import functools
import json
import re

from pyspark import Broadcast
from pyspark.sql import SparkSession

from ..shipping import ship

MAX_VOCAB_BYTES = 64 << 20
LONG_RUN = 10_000
#: The characters that the pattern counts as white space.
_BLANKS = re.compile(r"[\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]{%d,}" % LONG_RUN)

# Fixed value: how byte-level BPE of this family cuts a text into pieces before merging.
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def default_path() -> str:
    from blockfold import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _byte_letters() -> dict[str, int]:
    """The printable stand-in of each byte: itself where printable in Latin-1, else the next code point from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out = {chr(b): b for b in plain}
    rest = [b for b in range(256) if b not in set(plain)]
    return out | {chr(256 + i): b for i, b in enumerate(rest)}


class Encoder:
    """``ids(text)`` gives the ids that the vocabulary's own library gives without added special tokens."""

    def __init__(self, raw: bytes):
        import tiktoken

        spec = json.loads(raw)
        pre = spec.get("pre_tokenizer") or {}
        if spec["model"]["type"] != "BPE" or pre.get("type") != "ByteLevel" or pre.get("add_prefix_space"):
            raise ValueError("a byte-level BPE vocabulary without prefix space is needed")
        letters = _byte_letters()
        special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        ranks = {bytes(letters[c] for c in token): i for token, i in spec["model"]["vocab"].items() if token not in special}
        self._special = special
        self._apart = re.compile("(" + "|".join(map(re.escape, special)) + ")") if special else None
        self._core = tiktoken.Encoding("given", pat_str=PIECES, mergeable_ranks=ranks, special_tokens=special)

    def ids(self, text: str) -> list[int]:
        if len(text) >= LONG_RUN and _BLANKS.search(text):
            # Special strings written out in a text are single ids, and what stands before one ends there.
            parts = self._apart.split(text) if self._apart else [text]
            return [i for part in parts for i in ([self._special[part]] if part in self._special else self._with_runs(part))]
        return self._plain(text)

    def _plain(self, text: str) -> list[int]:
        if any(s in text for s in self._special):
            return self._core.encode(text, allowed_special="all", disallowed_special=())
        return self._core.encode_ordinary(text)

    def _with_runs(self, text: str) -> list[int]:
        out, at = [], 0
        for m in _BLANKS.finditer(text):
            end = m.end() if m.end() == len(text) else m.end() - 1
            out += self._plain(text[at : m.start()])
            out += self._core._core_bpe.encode_single_piece(text[m.start() : end].encode())
            at = end
        return out + self._plain(text[at:])


def share(spark: SparkSession, path: str | None = None) -> Broadcast:
    with open(path or default_path(), "rb") as f:
        raw = f.read(MAX_VOCAB_BYTES + 1)
    if len(raw) > MAX_VOCAB_BYTES:
        raise ValueError("the vocabulary file is larger than a vocabulary can be")
    ship(spark)
    return spark.sparkContext.broadcast(raw)


@functools.lru_cache(maxsize=2)
def _built(raw: bytes) -> Encoder:
    return Encoder(raw)


def encoder(shared: Broadcast) -> Encoder:
    """The encoder of this Python worker, built once."""
    return _built(shared.value)
