"""Benchmark decontamination (operator 2): template canonicalisation, native DataFrame functions only.

Numbers, names and units become typed placeholders, one token for one, so a re-parameterised question keeps its
template. Windows of WINDOW canonical tokens of every benchmark item (the whole item where it is shorter) are
hash-joined with all windows of every text; a window of placeholders alone keeps its values, so tables of numbers match
no template. A hit lies on a diagonal, the place in the text where the item would begin. Diagonals of one item that
are MAX_SHIFT or fewer tokens apart are one occurrence, as words put in or left out shift what follows. The tokens of
the item under an occurrence's windows are covered. A text holds an item if in some occurrence LEAST_SHARE or more of
its tokens are covered and the slots agree: each covered slot is read on the diagonal (of its windows the one with most
hits) that covers it; equal values of the item must stand against equal values of the text, different ones against
different ones. Items with fewer than LEAST_WORDS ordinary tokens are no template: their slots must have the same values.

At three tokens a window, an item keeps two windows of five with a fifth of its tokens changed, so an edited copy is
lost only where changes stand closer than three tokens.

A name is a capitalised word behind a lower-case letter, digit, comma or semicolon and a blank; a unit is one of UNITS
directly behind a number; a number is digits with inner points or commas.
Defined results: null or empty texts and items, and items without a token, hold nothing; of equally good occurrences the
first in the text is reported; repeated rows of a text give one result row an item; rows are told apart by doc_id and
text, so a null or repeated doc_id is safe; items with equal item_id are told apart by their text; empty tables give no
rows; other columns are not read.
"""

from __future__ import annotations

from functools import reduce
from operator import and_

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from farcell.llm.common import id_and_text, written

WINDOW = 3
MAX_SHIFT = 5
LEAST_SHARE = 0.8
LEAST_WORDS = 5
#: Item windows that are broadcast at most (five numbers each); beyond it the join shuffles.
BROADCAST_WINDOWS = 1_000_000
#: Texts (two longs each) that are picked out with a broadcast key list at most; beyond it the join shuffles.
BROADCAST_KEYS = 1_000_000
# Units of measure.
UNITS = ("km", "m", "cm", "mm", "kg", "g", "mg", "lb", "oz", "l", "ml", "mi", "ft", "in", "h", "hr", "hours", "min", "minutes", "s", "sec", "seconds", "days", "weeks", "years", "usd", "eur", "dollars", "euros", "cents", "miles", "meters", "metres", "feet", "inches", "pounds", "liters", "litres", "grams", "percent")
# Patterns, in the common part of Java's and RE2's syntax.
NAME_PATTERN = r"([\p{Ll}\p{N},;] )\p{Lu}\p{Ll}+"
UNIT_PATTERN = r"([0-9] ?)(?:" + "|".join(UNITS) + r")([^\p{L}\p{N}]|$)"
NUMBER_PATTERN = r"[0-9]+(?:[.,][0-9]+)*"
TOKEN_PATTERN = NUMBER_PATTERN + r"|\p{L}+"
SLOTS = ("znamez", "zunitz", "znumz")


def marked(text: Column) -> Column:
    """The text with placeholders for its slots."""
    for _ in range(2):  # neighbouring names overlap in the pattern; the second pass takes those between
        text = F.regexp_replace(text, NAME_PATTERN, "$1" + SLOTS[0])
    text = F.regexp_replace(text, UNIT_PATTERN, "$1" + SLOTS[1] + "$2")
    return F.regexp_replace(text, NUMBER_PATTERN, f" {SLOTS[2]} ")


def canonical(text: Column) -> Column:
    """Canonical tokens of a text: placeholders for slots, the others in lower case."""
    return F.transform(F.regexp_extract_all(marked(text), F.lit(TOKEN_PATTERN), F.lit(0)), F.lower)


def raw(text: Column) -> Column:
    """Tokens as they stand, one for each canonical token."""
    return F.regexp_extract_all(text, F.lit(TOKEN_PATTERN), F.lit(0))


def hashed(tokens: Column) -> Column:
    return F.transform(tokens, lambda t: F.xxhash64(t))


def windows(size: int) -> Column:
    """(place, hash) of all windows of `size` tokens; columns c and r are hashes of canonical and of raw tokens."""
    slots = [F.xxhash64(F.lit(s)) for s in SLOTS]

    def one(i: Column) -> Column:
        bare = reduce(and_, [F.get("c", i + k).isin(*slots) for k in range(size)])
        own, canon = (F.xxhash64(*[F.get(c, i + k) for k in range(size)]) for c in ("r", "c"))
        return F.struct(i.alias("place"), F.when(bare, own).otherwise(canon).alias("hash"))

    n = F.size("c")
    none = F.array().cast("array<struct<place:int,hash:bigint>>")
    return F.when(n >= size, F.transform(F.sequence(F.lit(0), n - size), one)).otherwise(none)


def item_windows(benchmark: DataFrame, size: int = WINDOW, id_col: str = "item_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """Items (item, item_id, n_tokens, width, n_windows, slots, vals, words) and their windows (item, n_tokens, width, at, hash)."""
    items = benchmark.select(benchmark[id_col].cast("long").alias("item_id"), F.coalesce(benchmark[text_col].cast("string"), F.lit("")).alias("text")).distinct()
    items = items.withColumn("tokens", canonical(F.col("text"))).withColumn("vals", raw(F.col("text"))).withColumn("n_tokens", F.size("tokens")).where("n_tokens > 0")
    items = items.withColumns({"c": hashed(F.col("tokens")), "r": hashed(F.col("vals")), "width": F.least(F.lit(size), F.col("n_tokens"))})
    items = items.withColumn("grams", F.coalesce(*[F.when(F.col("width") == k, windows(k)) for k in range(1, size + 1)]))
    items = items.withColumn("slots", F.filter(F.sequence(F.lit(0), F.col("n_tokens") - 1), lambda i: F.get("tokens", i).isin(*SLOTS)))
    items = items.withColumns({"words": F.col("n_tokens") - F.size("slots"), "n_windows": F.size("grams").cast("long"), "item": F.xxhash64("item_id", "text")})
    items = written(items.drop("text", "tokens", "c", "r"), "items")
    return items.drop("grams"), items.select("item", "n_tokens", "width", F.inline("grams")).withColumnRenamed("place", "at")


def hits(docs: DataFrame, grams: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, mark, item, n_tokens, width, at, place): window `at` of the item stands at token `place` of the text with that mark."""
    widths = [r.width for r in grams.select("width").distinct().collect()] or [WINDOW]  # one to WINDOW
    own = id_and_text(docs, id_col, text_col)
    own = own.select("doc_id", F.xxhash64("text").alias("mark"), hashed(canonical(F.col("text"))).alias("c"), hashed(raw(F.col("text"))).alias("r"))
    every = own.select("doc_id", "mark", F.inline(F.concat(*[windows(k) for k in widths])))
    small = grams.limit(BROADCAST_WINDOWS + 1).count() <= BROADCAST_WINDOWS
    return every.join(F.broadcast(grams) if small else grams, "hash").drop("hash")


def occurrences(met: DataFrame) -> DataFrame:
    """(doc_id, mark, item, n_tokens, width, first, spots): the hit windows (votes, back, at) of each occurrence; a window's diagonal is -back."""
    text = ["doc_id", "mark", "item"]
    # votes by diagonal first: partial aggregation leaves few rows to shuffle, and repeated rows count once
    votes = met.groupBy(*text, "n_tokens", "width", (F.col("place") - F.col("at")).alias("diagonal")).agg(F.collect_set("at").alias("ats"))
    by = Window.partitionBy(*text).orderBy("diagonal")
    new = F.coalesce(F.col("diagonal") - F.lag("diagonal").over(by) > MAX_SHIFT, F.lit(True))
    votes = votes.withColumn("span", F.sum(new.cast("int")).over(by))
    # each window keeps its best diagonal, so what is gathered has at most as many rows as the item has windows
    one = votes.select(*text, "n_tokens", "width", "span", F.struct(F.size("ats").alias("votes"), (-F.col("diagonal")).alias("back")).alias("place"), F.explode("ats").alias("at"))
    one = one.groupBy(*text, "n_tokens", "width", "span", "at").agg(F.max("place").alias("place"))
    return one.groupBy(*text, "n_tokens", "width", "span").agg(F.min(-F.col("place.back")).alias("first"), F.collect_list(F.struct("place.votes", "place.back", "at")).alias("spots"))


def contaminated(docs: DataFrame, benchmark: DataFrame, size: int = WINDOW, least_share: float = LEAST_SHARE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, mark, item_id, n_windows, n_found, share, n_slots) of every text and item that it holds."""
    items, grams = item_windows(benchmark, size, id_col="item_id", text_col="text")
    covered = F.size(F.array_distinct(F.flatten(F.expr("transform(spots, s -> sequence(s.at, s.at + width - 1))"))))
    found = occurrences(hits(docs, grams, id_col, text_col)).withColumn("share", covered / F.col("n_tokens"))
    found = written(found.where(F.col("share") >= least_share).drop("n_tokens", "width"), "held").join(items, "item")
    plain = found.where(F.size("slots") == 0)
    slotted = found.where(F.size("slots") > 0)
    keys = slotted.select("doc_id", "mark").distinct()
    text = id_and_text(docs, id_col, text_col).withColumn("mark_", F.xxhash64("text")).withColumnRenamed("doc_id", "doc_")
    keyed = text.join(narrow(keys), text.doc_.eqNullSafe(keys.doc_id) & (text.mark_ == keys.mark)).select("doc_id", "mark", raw(F.col("text")).alias("own")).dropDuplicates(["doc_id", "mark"])
    both = slotted.alias("f").join(keyed.alias("k"), F.expr("f.doc_id <=> k.doc_id and f.mark = k.mark"))
    over = "array_max(filter(spots, s -> s.at <= i and s.at > i - width))"
    pairs = F.expr(f"filter(transform(slots, i -> struct(get(vals, i) as a, get(k.own, i - {over}.back) as b)), p -> p.b is not null)")
    one_to_one = "size(array_distinct(pairs)) = size(array_distinct(pairs.a)) and size(array_distinct(pairs)) = size(array_distinct(pairs.b))"
    checked = both.withColumn("pairs", pairs).where(F.expr(f"{one_to_one} and (words >= {LEAST_WORDS} or forall(pairs, p -> p.a = p.b))"))
    out = ("f.doc_id", "f.mark", "f.item", "f.item_id", "f.n_windows", F.size("f.spots").cast("long").alias("n_found"), "f.share", F.size("f.slots").cast("long").alias("n_slots"), "f.first")
    every = plain.alias("f").select(*out).union(checked.select(*out))
    best = every.groupBy("doc_id", "mark", "item").agg(F.max(F.struct("share", -F.col("first"), "item_id", "n_windows", "n_found", "n_slots")).alias("o"))
    return best.select("doc_id", "mark", "o.item_id", "o.n_windows", "o.n_found", "o.share", "o.n_slots")


def narrow(keys: DataFrame) -> DataFrame:
    """keys with a broadcast hint if a count shows that they are few, so that texts need no shuffle."""
    return F.broadcast(keys) if keys.limit(BROADCAST_KEYS + 1).count() <= BROADCAST_KEYS else keys


def without_contaminated(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """The rows of docs that hold no item, with all their columns."""
    bad = contaminated(docs, benchmark, id_col=id_col, text_col=text_col, **how)
    bad = narrow(written(bad.select(F.col("doc_id").alias("bad_id"), F.col("mark").alias("bad_mark")).distinct(), "contaminated"))
    mark = F.xxhash64(F.coalesce(docs[text_col].cast("string"), F.lit("")))
    return docs.join(bad, docs[id_col].cast("long").eqNullSafe(F.col("bad_id")) & (mark == F.col("bad_mark")), "left_anti")


SQL = r"""
WITH items AS (
  SELECT row_number() OVER () AS item, item_id, tokens, vals, len(tokens) AS n, least(@WINDOW, len(tokens)) AS w FROM (
    SELECT item_id, list_transform(regexp_extract_all(@MARKED, '@TOKEN'), lambda t: lower(t)) AS tokens, regexp_extract_all(text, '@TOKEN') AS vals
    FROM (SELECT DISTINCT item_id::BIGINT AS item_id, coalesce(text, '') AS text FROM benchmark) b) t WHERE len(tokens) > 0
), docs AS (
  SELECT row_number() OVER () AS rid, doc_id, list_transform(regexp_extract_all(@MARKED, '@TOKEN'), lambda t: lower(t)) AS tokens, regexp_extract_all(text, '@TOKEN') AS own
  FROM (SELECT DISTINCT doc_id, coalesce(text, '') AS text FROM documents) d
), item_runs AS (
  SELECT item, n, w, i - 1 AS spot, list_slice(tokens, i, i + w - 1) AS run, list_slice(vals, i, i + w - 1) AS own FROM items, LATERAL (SELECT unnest(generate_series(1, n - w + 1)) AS i)
), item_grams AS (
  SELECT item, n, w, spot, CASE WHEN len(list_filter(run, lambda t: t IN @SLOTS)) = w THEN own ELSE run END AS gram FROM item_runs
), doc_runs AS (
  SELECT rid, i - 1 AS place, w, list_slice(tokens, i, i + w - 1) AS run, list_slice(own, i, i + w - 1) AS own
  FROM docs, (SELECT DISTINCT w FROM items) s, LATERAL (SELECT unnest(generate_series(1, len(tokens) - w + 1)) AS i)
), doc_grams AS (
  SELECT rid, place, CASE WHEN len(list_filter(run, lambda t: t IN @SLOTS)) = w THEN own ELSE run END AS gram FROM doc_runs
), votes AS (
  SELECT rid, item, n, w, place - spot AS diagonal, list(DISTINCT spot) AS spots FROM doc_grams d JOIN item_grams i USING (gram) GROUP BY ALL
), marked AS (
  SELECT *, coalesce(diagonal - lag(diagonal) OVER (PARTITION BY rid, item ORDER BY diagonal) > @SHIFT, true) AS new FROM votes
), spanned AS (
  SELECT *, sum(new::INT) OVER (PARTITION BY rid, item ORDER BY diagonal) AS span FROM marked
), placed AS (
  SELECT rid, item, n, w, span, spot, arg_max(diagonal, (len(spots), -diagonal)) AS diagonal, max(len(spots)) AS votes
  FROM (SELECT rid, item, n, w, span, diagonal, spots, unnest(spots) AS spot FROM spanned) t GROUP BY ALL
), covering AS (
  SELECT rid, item, span, count(DISTINCT k) AS covered FROM (SELECT rid, item, span, unnest(generate_series(spot, spot + w - 1)) AS k FROM placed) t GROUP BY ALL
), found AS (
  SELECT p.rid, p.item, p.span, any_value(p.n) AS n, any_value(c.covered) / any_value(p.n) AS share, count(*) AS n_found, min(p.diagonal) AS first
  FROM placed p JOIN covering c USING (rid, item, span) GROUP BY p.rid, p.item, p.span HAVING any_value(c.covered) / any_value(p.n) >= @SHARE
), slots AS (
  SELECT item, j FROM (SELECT item, tokens, unnest(generate_series(0, n - 1)) AS j FROM items) t WHERE tokens[j + 1] IN @SLOTS
), at_slots AS (
  SELECT f.rid, f.item, f.span, s.j, arg_max(p.diagonal, (p.votes, -p.diagonal, p.spot)) AS diagonal
  FROM found f JOIN slots s ON s.item = f.item JOIN placed p ON p.rid = f.rid AND p.item = f.item AND p.span = f.span AND p.spot <= s.j AND p.spot > s.j - p.w GROUP BY ALL
), pairs AS (
  SELECT a.rid, a.item, a.span, i.vals[a.j + 1] AS a, d.own[a.j + a.diagonal + 1] AS b FROM at_slots a JOIN items i USING (item) JOIN docs d USING (rid)
), ordinary AS (
  SELECT item, n - (SELECT count(*) FROM slots s WHERE s.item = i.item) AS words, (SELECT count(*) FROM slots s WHERE s.item = i.item) AS n_slots FROM items i
), agreeing AS (
  SELECT f.*, o.n_slots FROM found f JOIN ordinary o USING (item) LEFT JOIN pairs p USING (rid, item, span) GROUP BY ALL
  HAVING count(DISTINCT (p.a, p.b)) FILTER (p.a IS NOT NULL) = count(DISTINCT p.a) AND count(DISTINCT (p.a, p.b)) FILTER (p.a IS NOT NULL) = count(DISTINCT p.b)
    AND (any_value(o.words) >= @WORDS OR coalesce(bool_and(p.a = p.b), true))
), best AS (SELECT *, row_number() OVER (PARTITION BY rid, item ORDER BY share DESC, first) AS k FROM agreeing)
SELECT d.doc_id, i.item_id, (i.n - i.w + 1)::BIGINT AS n_windows, b.n_found::BIGINT AS n_found, round(b.share, 6) AS share, b.n_slots::BIGINT AS n_slots
FROM best b JOIN docs d USING (rid) JOIN items i USING (item) WHERE b.k = 1
"""


def sql() -> str:
    """The same in SQL, over runs of tokens instead of their hashes."""
    text = "text"
    for pattern, to in ((NAME_PATTERN, rf"\1{SLOTS[0]}"), (NAME_PATTERN, rf"\1{SLOTS[0]}"), (UNIT_PATTERN, rf"\1{SLOTS[1]}\2"), (NUMBER_PATTERN, f" {SLOTS[2]} ")):
        text = f"regexp_replace({text}, '{pattern}', '{to}', 'g')"
    out = SQL
    for name, value in (("MARKED", text), ("TOKEN", TOKEN_PATTERN), ("SLOTS", str(SLOTS)), ("WINDOW", WINDOW), ("SHIFT", MAX_SHIFT), ("SHARE", LEAST_SHARE), ("WORDS", LEAST_WORDS)):
        out = out.replace(f"@{name}", str(value))
    return out
