"""Secret scans (operator 1): patterns, and two character Markov models compared by log-likelihood ratio.

Both models are first-order chains over the alphabet of TOKEN, with add-one smoothing, trained from labelled samples:
random strings (drawn over several alphabets by a fixed seed) against ordinary identifiers and words (words of the table's own
texts are not needed; the sample is made from word parts, joined as names, paths and numbered names are). A token of the
text is a secret where the ratio per character reaches a threshold that is set on held-out labelled tokens.

Defined results: null text is empty: no spans and the hash of nothing; repeated rows each get their own equal row; null
doc_id is kept; an empty table gives no rows; other columns are not read. Texts of any length are scanned whole.
"""

from __future__ import annotations

import re
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame

from farcell.llm.spans import Span, scan_table

# Patterns of the base kinds.
ASSIGN = re.compile(
    r"([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])"
    r"[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)"
)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
LEAST_VALUE, LEAST_ACCESS = 6, 20
BASE_KINDS = ["assign", "access", "hex"]
KINDS = [*BASE_KINDS, "markov"]
#: Tokens that the models score: this long or longer, and of mixed make (see mixed), as ordinary long words are not.
LEAST_TOKEN = 16
TOKEN = re.compile(r"[A-Za-z0-9+/_=-]{%d,}" % LEAST_TOKEN)
DIGIT, LETTER, VOWEL = re.compile("[0-9]"), re.compile("[A-Za-z]"), re.compile("[AEIOUYaeiouy]")
#: Share of vowels under which a token of letters alone in one case is scored, and changes of case within it above which one in both is.
FEW_VOWELS, CASE_CHANGES = 0.2, 0.3
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
# Parts of ordinary identifiers.
PARTS = ("get set add user name file path data list index count value table column row time date size test build main config server client request response error handler parse read write open close start stop begin end next first last item page image video audio type class model view query result cache buffer stream socket thread process memory disk network update delete create insert select order group filter sort merge join split format string number version release status message event button window field record account address phone country language total price amount customer product report monthly figure section chapter the and for with from this that have which other about into time over such only some more than then when where while because through between under after before world people house water state great right place small large found still system program question number public school").split()


def base_spans(text: str) -> list[Span]:
    """Leftmost non-overlapping matches of each base kind; matches that are too short are dropped and not retried."""
    found: list[Span] = [("assign", *m.span()) for m in ASSIGN.finditer(text) if len(m[2]) >= LEAST_VALUE]
    found += [("access", *m.span()) for m in ACCESS.finditer(text) if m.end() - m.start() >= LEAST_ACCESS]
    return found + [("hex", *m.span()) for m in HEX.finditer(text)]


def mixed(token: str) -> bool:
    """Whether a token may be random: letters with digits, letters of changing case, or letters with few vowels."""
    if not LETTER.search(token):
        return False
    if DIGIT.search(token):
        return True
    letters = [c for c in token if c.isalpha()]
    changes = sum(a.islower() != b.islower() for a, b in zip(letters, letters[1:]))
    return changes > CASE_CHANGES * len(letters) or len(VOWEL.findall(token)) < FEW_VOWELS * len(letters)


def labelled(n: int = 6000, seed: int = 11) -> list[tuple[str, int]]:
    """Random strings (1) and ordinary identifiers (0), n of each."""
    rng, rows = np.random.default_rng(seed), []
    letters = ALPHABET[:62]
    alphabets = [letters, letters + "+/", letters + "_-", letters[:26] + letters[52:], letters[26:], "0123456789abcdef", letters[:52], letters[:26], letters[26:52]]
    for k in range(n):
        own = alphabets[k % len(alphabets)]
        rows.append(("".join(rng.choice(list(own), rng.integers(LEAST_TOKEN, 64))), 1))
        words = [str(w) for w in rng.choice(PARTS, rng.integers(3, 9))]
        style, digits = k % 6, str(rng.integers(0, 10 ** int(rng.integers(1, 9))))
        text = ("_".join(words), "-".join(words), words[0] + "".join(map(str.title, words[1:])), "/".join(words), "_".join(words).upper(), "".join(words))[style]
        rows.append((text + ("_", "-", "", "/v")[k % 4] + digits if k % 3 else digits[:4] + "-" + text, 0))
    return rows


class LikelihoodRatio:
    """Two chains over ALPHABET; score is the mean log ratio a step, random over ordinary."""

    def __init__(self, samples: list[tuple[str, int]]):
        self.code = np.full(128, -1, np.int64)
        for i, c in enumerate(ALPHABET):
            self.code[ord(c)] = i
        size = len(ALPHABET)
        held = samples[: len(samples) // 5]
        steps, first = np.ones((2, size, size)), np.ones((2, size))
        for text, label in samples[len(held) :]:
            x = self._codes(text)
            first[label, x[0]] += 1
            np.add.at(steps[label], (x[:-1], x[1:]), 1)
        logs, heads = np.log(steps / steps.sum(axis=2, keepdims=True)), np.log(first / first.sum(axis=1, keepdims=True))
        self.step, self.head = logs[1] - logs[0], heads[1] - heads[0]
        # the threshold lets no held-out identifier pass and stays above the even odds
        self.threshold = max(0.25, 0.05 + max(self.score(t) for t, y in held if not y))
        self.held_recall = float(np.mean([self.score(t) >= self.threshold for t, y in held if y]))

    def _codes(self, text: str) -> np.ndarray:
        return self.code[np.frombuffer(text.encode("ascii"), np.uint8)]

    def score(self, text: str) -> float:
        x = self._codes(text)
        return float((self.head[x[0]] + self.step[x[:-1], x[1:]].sum()) / len(x))


@lru_cache(maxsize=1)
def trained() -> LikelihoodRatio:
    return LikelihoodRatio(labelled())


def find(texts: list[str], model: LikelihoodRatio | None = None) -> list[tuple[list[Span], list[Span]]]:
    """(base, added) spans of each text. Added tokens don't touch a base span."""
    model, out = model or trained(), []
    for text in texts:
        base, more = base_spans(text), []
        for m in TOKEN.finditer(text):
            if mixed(m[0]) and all(m.end() <= a or b <= m.start() for _, a, b in base) and model.score(m[0]) >= model.threshold:
                more.append(("markov", *m.span()))
        out.append((base, more))
    return out


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, base_sha256, spans) of every row."""
    return scan_table(docs, lambda: find, BASE_KINDS, KINDS, id_col, text_col)
