"""Exact, cached use of a tokenizers-library vocabulary of the byte-level kind.

Its pre-tokeniser always cuts before a lone blank between two non-blank characters, and between a run of letters and
the punctuation that ends a word. A text may therefore be cut there and its pieces encoded one by one. Pieces repeat,
so each distinct one is encoded once and kept; the ids are those of the whole text.
"""

from __future__ import annotations

import os
import re
from array import array

import numpy as np

from farcell.llm.common import give_back

#: Pieces kept in a worker's cache at most. It bounds memory only; results do not depend on it.
CACHE_PIECES = 300_000
#: Places of the table of pieces met before, by hash, a byte each; two pieces in one place only make the second be kept early.
MET_PLACES = 1 << 21
#: Longest piece that is kept.
CACHE_CHARS = 48
#: Words that one call of the library gets.
CALL_WORDS = 512

_BLANKS = re.compile(r"\s\s")
_LONE_BLANK = re.compile(r"(?<=\S) (?=\S)")
_TAIL = ".,!?;:"


class Encoder:
    """Texts to little-endian unsigned 32-bit ids; equals encoding whole texts with add_special_tokens=False."""

    def __init__(self, vocabulary: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer, pre_tokenizers

        self.plain = Tokenizer.from_file(vocabulary)
        self.plain.encode_special_tokens = True
        # The same model for lists of words known to be one piece each, one word a line: no pattern has to run.
        self.lines = Tokenizer.from_file(vocabulary)
        self.lines.encode_special_tokens = True
        self.lines.pre_tokenizer = pre_tokenizers.Sequence(
            [pre_tokenizers.Split("\n", "removed"), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)]
        )
        self.width = np.array([len(token) for token, _ in sorted(self.plain.get_vocab().items(), key=lambda x: x[1])], np.int64)
        self.known: dict[str, bytes] = {}
        self.met = bytearray(MET_PLACES)
        give_back()  # what reading the vocabulary took for a while

    def _whole(self, texts: list[str]) -> list[bytes]:
        return [array("I", e.ids).tobytes() for e in self.plain.encode_batch_fast(texts, add_special_tokens=False)]

    def _words(self, words: list[str]) -> dict[str, bytes]:
        """Ids of " " + word for words made of letters alone."""
        calls = [words[i : i + CALL_WORDS] for i in range(0, len(words), CALL_WORDS)]
        got: dict[str, bytes] = {}
        for own, e in zip(calls, self.lines.encode_batch_fast([" " + "\n ".join(x) for x in calls], add_special_tokens=False)):
            ids = np.array(e.ids, np.uint32)
            # a word ends with the token at which the bytes so far, its blank among them, are all read
            ends = np.cumsum([len(x) + 1 if x.isascii() else len(x.encode()) + 1 for x in own])
            at = ((np.searchsorted(np.cumsum(self.width[ids]), ends) + 1) * 4).tolist()
            raw = ids.astype("<u4").tobytes()
            got |= zip(own, [raw[i:j] for i, j in zip([0, *at], at)])
        return got

    def encode(self, texts: list[str]) -> list[bytes]:
        known, cut, found, new = self.known, [], [], set()
        for text in texts:
            own = _LONE_BLANK.split(text) if _BLANKS.search(text) or text[:1].isspace() or text[-1:].isspace() else text.split(" ")
            ids = list(map(known.get, own))
            cut.append(own)
            found.append(ids)
            new.update([x for x, y in zip(own, ids) if y is None])
        got = self._new(new, sum(map(len, cut))) if new else {}
        out = []
        for head, own, ids in zip(self._whole([x[0] for x in cut]), cut, found):
            ids[0] = head
            if None in ids:
                ids = [got[x] if y is None else y for x, y in zip(own, ids)]
            out.append(b"".join(ids))
        return out

    def _new(self, new: set[str], of: int) -> dict[str, bytes]:
        """Ids of " " + piece for pieces that the cache lacks, which it keeps while there is room."""
        if len(self.known) > CACHE_PIECES and 4 * len(new) > of:
            self.known.clear()  # other words come now than those that filled it
        known = self.known
        cores = {x: x.rstrip(_TAIL) for x in new}
        simple = {x: core for x, core in cores.items() if core.isalpha()}
        words = self._words([c for c in set(simple.values()) if c not in known])
        tails = sorted({x[len(core) :] for x, core in simple.items()} - {""})
        tail_ids = {"": b""} | dict(zip(tails, self._whole(tails)))
        got = {x: (words[core] if core in words else known[core]) + tail_ids[x[len(core) :]] for x, core in simple.items()}
        rest = [x for x in new if x not in simple]
        got |= zip(rest, self._whole([" " + x for x in rest]))
        if len(known) <= CACHE_PIECES:
            # most pieces never come again, so one is kept the second time that it is new
            met = self.met
            for k, v in (words | got).items():
                if len(k) <= CACHE_CHARS:
                    at = hash(k) % MET_PLACES
                    if met[at]:
                        known[k] = v
                    else:
                        met[at] = 1
        return got


_ENCODERS: dict[str, Encoder] = {}


def encoder(vocabulary: str) -> Encoder:
    """One encoder for each Python worker and vocabulary."""
    if vocabulary not in _ENCODERS:
        _ENCODERS[vocabulary] = Encoder(vocabulary)
    return _ENCODERS[vocabulary]


def forget() -> None:
    """Drops this worker's encoders and what they keep."""
    _ENCODERS.clear()
