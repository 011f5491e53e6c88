import re

import pytest

from gramloom.llm.jaccard import near_duplicates


def brute(rows, width, percent):
    sets = []
    for _, text in rows:
        low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
        words = re.findall(r"[^\x20\x09-\x0D]+", low)
        if not words:
            sets.append(set())
        elif len(words) < width:
            sets.append({tuple(words)})
        else:
            sets.append({tuple(words[i : i + width]) for i in range(len(words) - width + 1)})
    name = [i for i, _ in rows]
    changed = True
    links = [(i, j) for i in range(len(rows)) for j in range(i) if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j])]
    while changed:
        changed = False
        for i, j in links:
            low = min(name[i], name[j])
            if name[i] != low or name[j] != low:
                name[i] = name[j] = low
                changed = True
    return sorted((rows[i][0], len(sets[i]), name[i]) for i in range(len(rows)))


@pytest.mark.parametrize(("width", "percent"), [(4, 85), (5, 80)])
def test_equals_brute_force_on_documents(spark, sf_small, width, percent, monkeypatch):
    monkeypatch.setattr("gramloom.llm.jaccard.COMMON_LEAST", 3)  # many common n-grams on a small table
    docs = spark.read.parquet(f"{sf_small}/documents.parquet").where("doc_id < 400")
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    got = sorted(tuple(r) for r in near_duplicates(docs, width=width, percent=percent).collect())
    assert got == brute(rows, width, percent)


def test_chains_short_texts_and_edge_cases(spark):
    base = [f"w{i}" for i in range(120)]
    rows = [(1, None), (2, ""), (3, " \n\t"), (4, "one two"), (5, "One  TWO"), (6, "one two three"), (7, "éa É b")]
    for k in range(12):  # neighbours link, the ends do not
        rows.append((20 + k, " ".join(base[k * 3 : k * 3 + 60])))
    rows += [(40, " ".join(["same"] * 500)), (41, " ".join(["same"] * 900)), (60, " ".join(base) + " " + "x" * 200_000), (61, " ".join(base))]
    rows += [(100 + k, " ".join([*base[:40], f"end{k}"])) for k in range(30)]
    docs = spark.createDataFrame([(i, t, "n") for i, t in rows], "doc_id long, text string, set_id string")
    got = sorted(tuple(r) for r in near_duplicates(docs, width=4, percent=85).collect())
    assert got == brute(rows, 4, 85)


def test_empty_table_and_null_ids(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert near_duplicates(empty).collect() == []
    rows = [(None, "a b c d e f"), (3, "a b c d e f"), (None, "else"), (3, "a b c d e f")]
    got = sorted(((r.doc_id, r.component_id) for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()), key=str)
    assert got == [(3, 3), (3, 3), (None, 3), (None, None)]
