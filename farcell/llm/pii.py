"""Personal data (operator 6): fixed patterns, and candidate gradient boosting beside them.

Generators with high recall propose spans, overlapping ones too: every run of neighbouring digit groups with 7 to 12 digits
(so each number of a list is proposed, and an unbroken one), spelled-out mail addresses, account numbers. Boosted trees over format features (digits, groups, separators, check sums) and context features (words
and characters around) give each a probability; a threshold of its kind, calibrated on held-out labelled candidates so
that LEAST_PRECISION is kept, selects redactions. Labelled candidates are made by rule from a fixed seed: personal
forms in personal contexts, and dates, amounts, versions, ids, hashes, clock times and measures in theirs.
Patterns' spans always stay; selected candidates that touch none of them are added.

Defined results: null text is empty: no spans and the hash of nothing; repeated rows each get their own equal row; null
doc_id is kept; an empty table gives no rows; other columns are not read. Texts of any length are scanned whole.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from farcell.llm.boosting import BoostedTrees
from farcell.llm.common import fresh, small_batches, tidy, widened
from farcell.llm.spans import Span, blanked, scan_table
from farcell.llm.token_files import text_chunks

# Patterns of the base kinds, without useless retries inside a run.
MAIL_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
MAIL_DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"(?<![0-9])[0-9]++(\.[0-9]++)(\.[0-9]++)(\.[0-9]++)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
BASE_KINDS = ["email", "ip", "card", "phone"]
ADDED_KINDS = ["local_phone", "national_id", "account", "spelled_email"]
KINDS = BASE_KINDS + ADDED_KINDS
# Generators of candidates.
GROUP = re.compile(r"[(][0-9]++[)]|[0-9]++")
GAP = re.compile(r"[\x20./-]{1,2}")
#: Groups of digits that one proposal spans at most, and its digits.
MOST_GROUPS, LEAST_DIGITS, MOST_DIGITS = 7, 7, 12
ACCOUNT = re.compile(r"(?<![0-9A-Za-z])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?(?![0-9A-Za-z])")
SPELLED = re.compile(r"[A-Za-z0-9._-]{2,40}\x20?[\[(]\x20?at\x20?[\])]\x20?[A-Za-z0-9-]{2,40}(?:\x20?(?:[\[(]\x20?dot\x20?[\])]|\.)\x20?[A-Za-z]{2,12}){1,3}")
LEAST_PRECISION = 0.995
# Context words by group.
CONTEXT = (("phone", "call", "tel", "fax", "mobile", "cell", "contact", "dial", "ring", "telefon", "téléphone", "teléfono"), ("ssn", "social", "security", "national", "id", "identity", "insurance", "passport", "tax"), ("iban", "account", "bank", "transfer", "konto", "compte", "cuenta"), ("mail", "email", "write", "reach", "address"), ("version", "page", "figure", "section", "isbn", "order", "invoice", "date", "on", "at", "release", "chapter", "table", "part", "build", "since", "until", "from", "price", "score"))
AROUND = 40


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if k % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d)
    return total % 10 == 0


def _only_digits(text: str) -> str:
    return "".join([c for c in text if "0" <= c <= "9"])


def _mails(text: str) -> Iterator[Span]:
    at, free = text.find("@"), 0
    while at >= 0:
        begin = at
        while begin > free and text[begin - 1] in MAIL_LOCAL:
            begin -= 1
        if begin < at and (m := MAIL_DOMAIN.match(text, at + 1)):
            yield "email", begin, m.end()
            free = m.end()
        at = text.find("@", max(at + 1, free))


def base_spans(text: str) -> list[Span]:
    """Leftmost non-overlapping matches of each base kind; failing matches are dropped and not retried."""
    found = list(_mails(text))
    for m in IP.finditer(text):
        parts = [x.lstrip("0") for x in m[0].split(".")]
        if all(len(x) <= 3 and int(x or "0") <= 255 for x in parts):
            found.append(("ip", *m.span()))
    for m in CARD.finditer(text):
        digits = _only_digits(m[0])
        if 12 <= len(digits) <= 19 and luhn(digits):
            found.append(("card", *m.span()))
    for m in PHONE.finditer(text):
        if 9 <= len(_only_digits(m[0])) <= 15:
            found.append(("phone", *m.span()))
    return found


def number_runs(text: str) -> list[tuple[int, int, int]]:
    """(begin, end, digits) of every run of neighbouring digit groups with 7 to 12 digits, overlapping ones too.

    Groups are neighbours with one or two separators between; from each group on there are MOST_GROUPS runs at most.
    """
    groups = [m.span() for m in GROUP.finditer(text)]
    counts = [sum("0" <= c <= "9" for c in text[a:b]) if b - a <= MOST_DIGITS + 2 else MOST_DIGITS + 1 for a, b in groups]
    joined = [GAP.fullmatch(text, b, c) is not None for (_, b), (c, _) in zip(groups, groups[1:])] + [False]
    ordinary = lambda c: not (c.isascii() and c.isalnum())
    out = []
    for i, (a, _) in enumerate(groups):
        if a and not ordinary(text[a - 1]):
            continue
        digits = 0
        for j in range(i, min(i + MOST_GROUPS, len(groups))):
            digits += counts[j]
            end = groups[j][1]
            if digits > MOST_DIGITS:
                break
            if digits >= LEAST_DIGITS and (end == len(text) or ordinary(text[end])):
                out.append((a, end, digits))
            if not joined[j]:
                break
    return out


def candidates(text: str) -> list[Span]:
    """Proposals of all generators, overlapping ones too; one number may be proposed as more than one kind."""
    found: list[Span] = []
    for a, b, n in number_runs(text):
        found.append(("local_phone", a, b))
        if n >= 8:
            found.append(("national_id", a, b))
    found += [("account", *m.span()) for m in ACCOUNT.finditer(text)]
    if "at" in text and ("[" in text or "(" in text):
        found += [("spelled_email", *m.span()) for m in SPELLED.finditer(text)]
    return found


_LEFT, _RIGHT, _GAPS = re.compile(r"([0-9]+)[)]?([\x20./-]{1,2})$"), re.compile(r"[\x20./-]{1,2}[(]?([0-9]+)"), re.compile(r"(?<=[0-9)])[\x20./-]{1,2}(?=[0-9(])")
_GROUP, _LETTERS = re.compile(r"[0-9]+"), re.compile(r"[^\W\d_]+")


def features(text: str, span: Span) -> list[float]:
    kind, a, b = span
    own, before, after = text[a:b], text[max(0, a - AROUND) : a], text[b : b + AROUND // 2]
    groups = [len(g) for g in _GROUP.findall(own)] or [0]
    left, right = set(_LETTERS.findall(before.lower())), set(_LETTERS.findall(after.lower()))
    digits = _only_digits(own)
    shape = groups + [0] * 4
    # whether more of the same run stands before or behind, and what parts the span's own groups
    ahead, behind = _LEFT.search(before), _RIGHT.match(after)
    gaps = {g for g in _GAPS.findall(own)}
    return [
        float(len(ahead[1]) if ahead else 0), float(len(behind[1]) if behind else 0), float(ahead is not None and ahead[2] in gaps), float(behind is not None and behind[0][: -len(behind[1])].strip("()") in gaps), len(gaps), float(" " in gaps),
        KINDS.index(kind), len(own), len(digits), len(groups), max(groups), min(groups), *shape[:4], own.count("-"), own.count("."), own.count("/"), own.count(" "), own.count("("),
        float(own[:1] == "("), sum(c.isalpha() for c in own), float(digits[:1] == "0"), float(len(digits) > 1 and luhn(digits)),
        float(before[-1:] in "$€£#") if before else 0.0, float(after[:1] in "%€$") if after else 0.0, float(digits[:2] in ("19", "20")), float(before[-1:] in "=:_/"),
        *(float(bool(left & set(words))) for words in CONTEXT[:4]), float(bool((left | right) & set(CONTEXT[4]))),
    ]


def labelled(n: int = 4000, seed: int = 5) -> list[tuple[str, Span, int]]:
    """Texts with one made span each: personal forms (1) and other numbers and names (0)."""
    rng, rows = np.random.default_rng(seed), []
    filler = "the of and to in that it was for on are with as his they be at one have this from or had by hot word but what some we can out other were all there when up use your how said an each she".split()

    def digits(k: int) -> str:
        return "".join(map(str, rng.integers(0, 10, k)))

    def pick(words) -> str:
        return str(words[rng.integers(len(words))])

    def words(k: int) -> str:
        return " ".join(pick(filler) for _ in range(k))

    def personal() -> tuple[str, str, str]:
        form = rng.integers(10)
        cue = lambda g: pick(CONTEXT[g])
        if form == 0:
            return "local_phone", f"({digits(3)}) {digits(3)}-{digits(4)}", cue(0) if rng.random() < 0.7 else ""
        if form == 1:
            return "local_phone", f"{digits(3)}-{digits(3)}-{digits(4)}", cue(0)
        if form == 2:
            return "local_phone", f"0{digits(3)} {digits(3)} {digits(4)}", cue(0)
        if form == 3:
            return "local_phone", f"{digits(3)}.{digits(3)}.{digits(4)}", cue(0)
        if form == 4:
            return "national_id", f"{digits(3)}-{digits(2)}-{digits(4)}", cue(1)
        if form in (5, 6):
            return "account", pick(["DE", "FR", "ES", "GB", "IT", "NL"]) + digits(2) + "".join(pick(["", " "])[:1] + digits(4) for _ in range(int(rng.integers(3, 6)))), cue(2) if rng.random() < 0.8 else ""
        if form == 8:
            return "local_phone", digits(10), cue(0)
        if form == 9:
            return "national_id", digits(9), cue(1)
        return "spelled_email", f"{pick(filler)}.{pick(filler)} [at] {pick(filler)}{pick(filler)} [dot] com", cue(3) if rng.random() < 0.7 else ""

    def other() -> tuple[str, str, str]:
        form = rng.integers(12)
        cue, kind = pick(CONTEXT[4]), pick(["local_phone", "national_id"])
        if form == 0:
            return kind, f"{rng.integers(1900, 2100)}-{rng.integers(1, 13):02d}-{rng.integers(1, 29):02d}", cue
        if form == 1:
            return kind, f"{rng.integers(1, 29):02d}/{rng.integers(1, 13):02d}/{rng.integers(1900, 2100)}", cue
        if form == 2:
            return kind, f"{rng.integers(1, 99)}.{digits(3)}.{digits(3)}", pick([cue, "", "$"])
        if form == 3:
            return kind, f"978-{digits(1)}-{digits(3)}-{digits(5)}"[:14], "isbn"
        if form == 4:
            return kind, " ".join(digits(int(rng.integers(1, 5))) for _ in range(int(rng.integers(3, 5)))), pick([cue, "", pick(filler)])
        if form == 5:
            return kind, f"{digits(4)}-{digits(4)}", cue
        if form == 6:
            return "account", "".join(pick(list("ABCDEFGHJKLMNP")) for _ in range(2)) + digits(2) + "".join(pick(["AB", "X", "Q7", "K"]) + digits(2) for _ in range(6))[:16], pick(["build", "order", "part"])
        if form == 7:
            return "spelled_email", f"{pick(filler)} (at) {pick(filler)}.{pick(['later', 'the', 'she', 'they'])}", pick(filler)
        if form == 9:
            return kind, digits(int(rng.integers(7, 13))), pick([cue, "", pick(filler)])
        if form == 10:
            return kind, f"{digits(4)} {digits(3)} {digits(4)} {rng.integers(1900, 2100)}-{rng.integers(1, 13):02d}-{rng.integers(1, 29):02d}"[9:], pick([cue, "", pick(filler)])
        if form == 11:
            return kind, " ".join(digits(int(rng.integers(1, 7))) for _ in range(int(rng.integers(4, 12)))), pick([cue, "", pick(filler)])
        return kind, f"{digits(2)}-{digits(3)}-{digits(3)}", pick(["part", "order", "build", "section"])

    for k in range(n):
        kind, own, cue = personal() if k % 2 else other()
        head = f"{words(int(rng.integers(1, 12)))} {cue}{pick([' ', ': ', ' is ', ' no. '])}" if cue else words(int(rng.integers(1, 12))) + " "
        body, spans = own, [(len(head), len(head) + len(own))]
        if k % 2 and kind in ("local_phone", "national_id") and rng.random() < 0.4:  # in a list of its like, or before a date
            form = re.sub("[0-9]", lambda m: str(rng.integers(10)), own)
            more = form if rng.random() < 0.6 else f"{rng.integers(1900, 2100)}-{rng.integers(1, 13):02d}-{rng.integers(1, 29):02d}"
            body = f"{own}{pick([' ', '. ', ', ', ' / '])}{more}"
            spans += [(len(head) + len(body) - len(more), len(head) + len(body))] * (more is form)
        text = head + body + " " + words(int(rng.integers(1, 12)))
        if k % 2:
            rows += [(text, (kind, *at), 1) for at in spans]
        # all other proposals in the text are wrong: other cuts of the same run, and the same number as another kind
        rows += [(text, span, 0) for span in candidates(text) if not (k % 2 and span[0] == kind and span[1:] in spans)]
    return rows


@lru_cache(maxsize=1)
def trained() -> tuple[BoostedTrees, dict[str, float]]:
    """The trees, and each added kind's least probability."""
    rows = labelled()
    x, y = np.array([features(t, s) for t, s, _ in rows], float), np.array([label for *_, label in rows])
    held = np.arange(len(rows)) % 10 >= 7
    trees = BoostedTrees().fit(x[~held], y[~held])
    p, kinds, least = trees.probability(x[held]), np.array([s[0] for _, s, _ in rows])[held], {}
    for kind in ADDED_KINDS:
        own, label = p[kinds == kind], y[held][kinds == kind]
        order = np.argsort(-own)
        kept = np.cumsum(label[order]) / np.arange(1, len(order) + 1) >= LEAST_PRECISION
        least[kind] = max(0.9, float(own[order][np.nonzero(kept)[0][-1]]) if kept.any() else 2.0)
    return trees, least


def find(texts: list[str]) -> list[tuple[list[Span], list[Span]]]:
    """(base, added) spans of each text."""
    trees, least = trained()
    bases, where, proposed, rows = [base_spans(t) for t in texts], [], [], []
    for i, text in enumerate(texts):
        for span in candidates(text):
            if all(span[2] <= a or b <= span[1] for _, a, b in bases[i]):
                where.append(i)
                proposed.append(span)
                rows.append(features(text, span))
    added: list[list[Span]] = [[] for _ in texts]
    if rows:
        for p, i, span in sorted(zip(trees.probability(np.array(rows, float)), where, proposed), key=lambda r: (-r[0], r[1], r[2][1], r[2][0])):
            if p >= least[span[0]] and all(span[2] <= a or b <= span[1] for _, a, b in added[i]):
                added[i].append(span)
    return list(zip(bases, added))


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans) of every row."""
    return scan_table(docs, lambda: find, BASE_KINDS, KINDS, id_col, text_col)


def redacted(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """docs with every found span of the text replaced by its kind in brackets; other columns and null texts stay."""
    name = fresh(docs, "redacted")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tidy()
        for batch in batches:
            at = batch.schema.get_field_index(text_col)
            texts, out = batch.column(at).to_pylist(), []
            for part in text_chunks([t or "" for t in texts]):
                own = texts[part]
                out += [t if t is None else blanked(t, base + more, lambda kind: f"[{kind}]") for t, (base, more) in zip(own, find([t or "" for t in own]))]
            yield batch.append_column(name, pa.array(out, pa.string()))

    cast = small_batches(docs).withColumn(text_col, docs[text_col].cast("string"))
    return cast.mapInArrow(run, widened(cast.schema, **{name: "string"})).withColumn(text_col, F.col(name)).drop(name)
