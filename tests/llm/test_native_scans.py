import random
import re

import duckdb
from helpers import docs

from farcell.llm import decontam, license_scan
from farcell.llm.common import load


def in_duckdb(sql, **tables):
    con = duckdb.connect()
    for name, table in tables.items():
        con.register(f"arrow_{name}", table.toArrow())
        con.execute(f"CREATE TABLE {name} AS SELECT * FROM arrow_{name}")
    return con.execute(sql).fetchall()


ODD = [None, "", "under the MIT License", "UNDER the mit, license under the MIT license", "cc by nc cc-by-nc", "Apache License, Version 2.0", "x " * 3000 + "CC BY-NC 4.0", "é under the mit licensé", "cc by",
       "Permission is hereby granted, free of charge, to any person who is obtaining a copy of this software and associated documentation files", "permission is hereby granted to nobody at all"]


def test_license_scan_equals_sql_and_patterns(spark, sf):
    table = load(spark, sf, "documents")
    odd = docs(spark, ODD + ODD[:4], [*range(len(ODD)), 2, 3, None, None])
    for t in (table, odd, odd.limit(0)):
        got = sorted(map(tuple, license_scan.scan(t).collect()), key=str)
        assert got == sorted(in_duckdb(license_scan.sql(), documents=t), key=str)
    by_id = {r.doc_id: r for r in license_scan.scan(table).collect()}
    for r in table.collect():
        words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), r.text))
        places = sorted((k, label) for phrase, label in license_scan.PHRASES for k in range(len(words)) if words[k : k + len(phrase.split())] == phrase.split())
        found = by_id[r.doc_id]
        assert (found.n_words, found.n_base) == (len(words), len(places))
        assert (found.first_word, found.last_word) == ((places[0][0], places[-1][0]) if places else (None, None))
        assert found.base_labels == ",".join(sorted({x[1] for x in places}))


def test_words_put_into_a_template_are_merged(spark):
    got = {r.doc_id: r.labels for r in license_scan.scan(docs(spark, ODD)).collect()}
    assert got[9] == "mit" and got[10] == ""


def held(rows):
    return sorted(((r.doc_id, r.item_id, r.n_windows, r.n_found, round(r.share, 6), r.n_slots) for r in rows), key=str)


def test_decontamination_equals_sql(spark, sf):
    table, bench = load(spark, sf, "documents"), load(spark, sf, "benchmark")
    got = held(decontam.contaminated(table, bench).collect())
    assert got == sorted(in_duckdb(decontam.sql(), documents=table, benchmark=bench), key=str) and got


def test_slots_names_and_units(spark):
    item = "On Monday the farmer, Mary, sold 12 kg of apples and then 15 kg of pears to her neighbour, while 12 boxes stayed behind in the shed."
    same = item.replace("12", "31").replace("15", "48").replace("Mary", "Peter")
    clash = item.replace("12 kg", "31 kg").replace("12 boxes", "99 boxes")
    other = "On Monday nobody sold anything to anyone, and the shed stayed as empty as it had been before, with no apples at all."
    rows = [item, "Before. " + same + " After.", clash, other, None, "", "x " * 5000 + same, same]
    bench = spark.createDataFrame([(1, item, "x"), (1, item, "x"), (2, None, "x"), (3, "too short", "x"), (4, "", "x")], "item_id long, text string, hash string")
    for t in (docs(spark, rows, [0, 1, 2, 3, None, 5, 6, 6]), docs(spark, [])):
        got = held(decontam.contaminated(t, bench).collect())
        assert got == sorted(in_duckdb(decontam.sql(), documents=t, benchmark=bench), key=str)
        assert sorted(r[0] for r in got) == ([0, 1, 6, 6] if got else [])
    kept = decontam.without_contaminated(docs(spark, rows), bench)
    assert kept.columns == docs(spark, []).columns and sorted(r.doc_id for r in kept.collect()) == [2, 3, 4, 5]
    assert decontam.contaminated(docs(spark, rows), bench.limit(0)).collect() == []


UNIT = "(?:" + "|".join(decontam.UNITS) + ")"


def plain_tokens(text):
    """(canonical, raw) tokens of ASCII texts, in plain loops."""
    own = [(m[0], m.start(), m.end()) for m in re.finditer(r"[0-9]+(?:[.,][0-9]+)*|[A-Za-z]+", text)]
    out = []
    for k, (word, a, b) in enumerate(own):
        if word[0].isdigit():
            out.append("#")
        elif k and own[k - 1][0][-1].isdigit() and text[own[k - 1][2] : a] in ("", " ") and re.fullmatch(UNIT, word):
            out.append("%")
        elif re.fullmatch("[A-Z][a-z]+", word) and re.search("[a-z0-9,;] $", text[:a]):
            out.append("@")
        else:
            out.append(word.lower())
    return out, [w for w, _, _ in own]


def plain_holds(text, item):
    """Whether some alignment of the item along the text, found by longest common subsequence near each diagonal, agrees in 0.8 of the tokens with one-to-one slots."""
    (t, raw_t), (q, raw_q) = plain_tokens(text), plain_tokens(item)
    if not q:
        return False
    for start in range(-2, len(t)):
        lo, hi = max(0, start - 3), min(len(t), start + len(q) + 6)
        n, m = len(q), hi - lo
        best = [[0] * (m + 1) for _ in range(n + 1)]
        for i in range(n - 1, -1, -1):
            for j in range(m - 1, -1, -1):
                best[i][j] = best[i + 1][j + 1] + 1 if q[i] == t[lo + j] else max(best[i + 1][j], best[i][j + 1])
        if best[0][0] < 0.8 * n:
            continue
        i = j = 0
        pairs = set()
        while i < n and j < m:
            if q[i] == t[lo + j]:
                pairs |= {(raw_q[i], raw_t[lo + j])} if q[i] in "#%@" else set()
                i, j = i + 1, j + 1
            elif best[i + 1][j] >= best[i][j + 1]:
                i += 1
            else:
                j += 1
        if len(pairs) == len({a for a, _ in pairs}) == len({b for _, b in pairs}) and (sum(c not in "#%@" for c in q) >= 5 or all(a == b for a, b in pairs)):
            return True
    return False


def test_recall_on_edited_and_reparameterised_copies(spark):
    """Against an independent alignment: copies with other values, words changed, put in and left out, in long and short items."""
    rng = random.Random(4)
    vocabulary = ["".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rng.randrange(3, 9))) for _ in range(400)]
    word = lambda: rng.choice(vocabulary)
    items = []
    for k in range(30):
        own = [word() for _ in range(rng.randrange(12, 45))]
        for _ in range(k % 5):
            own[rng.randrange(1, len(own))] = rng.choice([f"{rng.randrange(2, 99)} kg", str(rng.randrange(2, 9999)), "Mary", "Peter"])
        items.append(" ".join(own))
    texts = []
    for k, item in enumerate(items * 6):
        own = re.sub("[0-9]+", lambda m, k=k: str(int(m[0]) * 3 + k % 7 + 1), item).replace("Mary", "Paula").split(" ") if k % 2 else item.split(" ")
        for _ in range((k // 30) % 3):
            at, how = rng.randrange(2, len(own) - 2), rng.randrange(3)
            own[at : at + 1] = [[word()], [own[at], word(), word()], []][how]
        texts.append(" ".join([word() for _ in range(rng.randrange(0, 60))] + own + [word() for _ in range(rng.randrange(0, 60))]))
    texts += [" ".join(word() for _ in range(120)) for _ in range(40)]
    items += ["What is 2+2?", "Name the capital"]
    texts += ["We asked what is 2+2? Nobody knew.", "We asked what is 3+3? Nobody knew.", "please name the capital of it", items[3].replace(items[3].split(" ")[5], "zzz") + " and " + items[3]]
    bench = spark.createDataFrame([(k, t) for k, t in enumerate(items)], "item_id long, text string")
    got = {(r.doc_id, r.item_id) for r in decontam.contaminated(docs(spark, texts), bench).collect()}
    near = {(d, k % 30) for d, k in enumerate(range(180))} | {(220, 30), (222, 31), (223, 3)}
    want = {(d, i) for d, i in near if plain_holds(texts[d], items[i])}
    assert len(want) > 150 and len(got & want) / len(want) >= 0.95
    assert all(plain_holds(texts[d], items[i]) for d, i in got) and not any(180 <= d < 220 or d == 221 for d, _ in got)
    assert {(220, 30), (222, 31), (223, 3)} <= got


def test_every_occurrence_and_edited_slots_count(spark):
    item = "A farmer sold 12 kg of apples and 15 kg of pears while 12 boxes stayed behind in the old wooden shed today"
    clash = item.replace("12 kg", "31 kg").replace("12 boxes", "99 boxes")
    texts = [clash + ". Then: " + item, item.replace("apples and", "apples, as we all know, and"), clash, item.replace("12", "7").replace("15", "8").replace("old ", "")]
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    got = decontam.contaminated(docs(spark, texts), bench)
    assert sorted(r.doc_id for r in got.collect()) == [0, 1, 3]
    assert held(got.collect()) == sorted(in_duckdb(decontam.sql(), documents=docs(spark, texts), benchmark=bench), key=str)


def test_whole_notices_by_words_and_order(spark):
    """Whole, edited and shuffled notices; a notice's words in another order are no notice."""
    rng = random.Random(6)
    notices = [(text, label) for text, label in license_scan.NOTICES if len(text.split()) > 60]
    texts, want = [], []
    for text, label in notices:
        words = text.split()
        edited = list(words)
        for _ in range(len(words) // 40):
            at = rng.randrange(3, len(edited) - 3)
            edited[at : at + 1] = rng.choice([["other"], [edited[at], "and", "so"], []])
        runs = [words[k : k + 6] for k in range(0, len(words), 6)]
        rng.shuffle(runs)
        texts += ["Notice. " + text.title() + " End.", " ".join(edited), " ".join(w for run in runs for w in run), " ".join(words[: len(words) // 2])]
        want += [label, label, None, None]
    table = docs(spark, texts)
    got = {r.doc_id: set(r.labels.split(",")) for r in license_scan.scan(table).collect()}
    for k, label in enumerate(want):
        assert label is None or label in got[k]
    assert all(notices[k // 4][1] not in got[k] or any(notices[k // 4][1] == c for _, c in license_scan.CLAUSES) for k in got if want[k] is None and k % 4 == 2)
    assert sorted(map(tuple, license_scan.scan(table).collect()), key=str) == sorted(in_duckdb(license_scan.sql(), documents=table), key=str)
