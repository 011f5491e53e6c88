import random

from gramloom.llm.decontaminate import contaminated
from gramloom.llm.quality import quality_verdicts


def prose(seed, n):
    rng = random.Random(seed)
    return " ".join("".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(2, 9))) for _ in range(n))


def test_planted_passages(spark):
    item = prose(1, 60)
    edited = item[:50] + "Q" + item[51:120] + item[121:]
    docs = [(1, prose(2, 200) + " " + item + " " + prose(3, 50)), (2, prose(4, 40) + "\n" + edited.upper().replace(" ", ", ")), (3, prose(5, 300)), (4, None), (5, "")]
    got = contaminated(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame([(7, item), (8, prose(9, 50)), (9, None)], "item_id long, text string")).collect()
    assert {(r["doc_id"], r["item_id"]) for r in got} == {(1, 7), (2, 7)}
    assert min(r["edits"] for r in got if r["doc_id"] == 1) == 0


def test_base_rule_and_counts(spark):
    docs = [(1, "a b c " * 30, "en"), (2, prose(6, 80) + "\nx # y\nx # y", None), (3, None, "en"), (4, "", "de")]
    rows = quality_verdicts(spark.createDataFrame(docs, "doc_id long, text string, lang string"), spark.createDataFrame([], "doc_id long, quality string, toxic int")).collect()
    got = {r["doc_id"]: r for r in rows}
    assert got[1]["base_failed"] and got[1]["n_words"] == 90 and got[1]["n_repeat_words"] == 90
    assert got[2]["kept"] and (got[2]["n_symbols"], got[2]["n_dup_lines"], got[2]["n_words"]) == (2, 1, 86)
    assert not got[3]["kept"] and not got[4]["kept"]


def test_passages_of_items_at_every_offset(spark):
    item = prose(21, 70)[:384]
    rows, want = [], set()
    for length in (80, 97, 190):
        for at in range(0, 384 - length + 1, 7 if length > 80 else 1):
            rows.append((len(rows), prose(1000 + at, 12) + " " + item[at : at + length] + " " + prose(3000 + at, 12)))
            want.add(rows[-1][0])
    rows.append((10_000, prose(5, 400)))
    got = contaminated(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame([(7, item)], "item_id long, text string")).collect()
    assert {r["doc_id"] for r in got} == want


def test_short_item_with_one_word_replaced(spark):
    item = prose(31, 30)[:80]
    words = item.split()
    k = next(k for k, w in enumerate(words) if len(w) == 8)
    words[k] = "zyxwvuts"
    got = contaminated(spark.createDataFrame([(1, prose(2, 50) + " " + " ".join(words) + " " + prose(3, 50))], "doc_id long, text string"), spark.createDataFrame([(7, item)], "item_id long, text string")).collect()
    assert [(r["doc_id"], r["edits"]) for r in got] == [(1, 8)]


def reduced(text):
    return " ".join("".join(c.lower() if c.isalnum() else " " for c in text or "").split())


def least_edits(window, body):
    """Of aligning the window anywhere in the body."""
    import numpy as np

    row = np.zeros(len(body) + 1, int)
    letters = np.array([ord(c) for c in body])
    for i, c in enumerate(window):
        now = np.minimum(row[1:] + 1, row[:-1] + (letters != ord(c)))
        now = np.append(i + 1, now)
        now = np.minimum.accumulate(now - np.arange(len(now))) + np.arange(len(now))
        row = now
    return int(row.min())


def test_equals_brute_force(spark):
    rng = random.Random(5)
    items = [(k, prose(200 + k, rng.randint(6, 40))) for k in range(6)] + [(50, "x"), (51, ""), (None, prose(1, 30)), (52, prose(77, 14)[:83])]
    docs = []
    for i in range(60):
        k, item = items[rng.randrange(6)]
        at = rng.randrange(max(1, len(item) - 70))
        part = list(item[at : at + rng.randint(60, 140)])
        for _ in range(rng.randint(0, 13)):
            j = rng.randrange(len(part))
            part[j : j + rng.randint(0, 1)] = rng.choice(["", "q", "z", "zz"])
        docs.append((i, prose(700 + i, 25) + " " + "".join(part) + " " + prose(900 + i, 25), i))
    docs += [(90, None, 0), (91, "", 0), (92, docs[0][1], 0), (92, docs[0][1], 0), (None, docs[0][1], 0)]
    want = []
    for i, text, _ in docs:
        body = reduced(text)
        for k, item in items:
            own = reduced(item)
            if k is None or len(own) < 12:
                continue
            size = min(80, len(own))
            allowed = max(0, min(int(0.1 * size), (size - 8) // 8))
            starts = sorted({min(s, max(0, len(own) - size)) for s in range(0, max(len(own) - size, 0) + 10, 10)})
            if any(least_edits(own[s : s + size], body) <= allowed for s in starts):
                want.append((str(i), k))
    got = contaminated(spark.createDataFrame(docs, "doc_id long, text string, item_id long"), spark.createDataFrame(items, "item_id long, text string")).collect()
    assert sorted((str(r["doc_id"]), r["item_id"]) for r in got) == sorted(want) and len(want) > 20


def test_empty_tables(spark):
    docs, items = spark.createDataFrame([(1, prose(1, 60))], "doc_id long, text string"), spark.createDataFrame([(1, prose(1, 60))], "item_id long, text string")
    assert contaminated(docs.limit(0), items).collect() == [] and contaminated(docs, items.limit(0)).collect() == []
