import random

from gramloom.llm.linedup import dedup_lines


def words(seed, n):
    rng = random.Random(seed)
    return " ".join(f"w{rng.randrange(10**9)}" for _ in range(n))


def test_long_line_of_many_documents_goes_from_all_but_the_first(spark):
    hot = words(0, 60)
    rows = [(i, "\n".join([words(10 + i, 12), hot, words(500 + i, 12)] if i % 10 == 3 else [words(10 + i, 12)])) for i in range(100)]
    got = {r.doc_id: r for r in dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, text in rows:
        want = text.replace(hot + "\n", "") if i != 3 else text
        assert got[i].kept_text == want and got[i].n_deleted == (i % 10 == 3 and i != 3)


def test_block_of_short_lines_with_other_first_holders(spark):
    a, b, c = words(1, 6), words(2, 3), words(3, 6)
    rows = [(1, a + "\n" + words(4, 12)), (2, b + "\n" + words(5, 12)), (3, words(6, 12) + "\n" + c)]
    rows += [(k, "\n".join([words(10 + k, 12), a, "", b, c, words(20 + k, 12)])) for k in (4, 5)]
    rows.append((6, "\n".join([words(30, 12), b, a, words(31, 12)])))
    got = {r.doc_id: r for r in dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert {i: r.n_deleted for i, r in got.items()} == {1: 0, 2: 0, 3: 0, 4: 0, 5: 3, 6: 0}
    assert a not in got[5].kept_text and c not in got[5].kept_text and a in got[4].kept_text


def test_blocks_equal_brute_force(spark):
    """Lines keep one order in all documents, so every common run of lines is aligned: what goes is what
    lies in a run of ten words or more that an earlier document has in one piece."""
    rng = random.Random(11)
    pool = [words(k, rng.randint(1, 7)) for k in range(60)] + [words(900 + k, 12) for k in range(6)]
    docs = []
    for i in range(80):
        lines = []
        at = rng.randrange(20)
        while at < len(pool) and len(lines) < 14:
            run = rng.randint(1, 5)
            lines += pool[at : at + run]
            at += run + rng.randint(0, 12)
            if rng.random() < 0.4:
                lines.append(words(5000 + 100 * i + at, rng.randint(1, 12)))
        docs.append((i, lines))
    want = {}
    for i, lines in docs:
        gone = set()
        for e, earlier in docs:
            if e >= i:
                break
            spot = {line: k for k, line in enumerate(earlier)}
            k = 0
            while k < len(lines):
                if lines[k] not in spot:
                    k += 1
                    continue
                j = k
                while j + 1 < len(lines) and spot.get(lines[j + 1], -9) == spot[lines[j]] + 1:
                    j += 1
                if sum(len(x.split()) for x in lines[k : j + 1]) >= 10:
                    gone |= set(range(k, j + 1))
                k = j + 1
        want[i] = [x for k, x in enumerate(lines) if k not in gone]
    rows = spark.createDataFrame([(i, "\n".join(lines)) for i, lines in docs], "doc_id long, text string")
    got = {r.doc_id: r.kept_text for r in dedup_lines(rows, common=1.0).collect()}
    assert got == {i: "\n".join(x) for i, x in want.items()}
    assert 50 < sum(len(lines) - len(want[i]) for i, lines in docs)


def test_odd_rows(spark):
    assert dedup_lines(spark.createDataFrame([], "doc_id long, text string, line long")).collect() == []
    long = words(77, 15)
    rows = [(None, long), (1, None), (2, ""), (3, "\n \n"), (4, long), (4, long), (5, long + "\n" + "x " * 50_000), (6, long)]
    got = sorted((str(r.doc_id), r.n_lines, r.n_deleted) for r in dedup_lines(spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, line int")).collect())
    assert got == sorted([("None", 1, 0), ("1", 1, 0), ("2", 1, 0), ("3", 3, 0), ("4", 1, 0), ("4", 1, 0), ("5", 2, 1), ("6", 1, 1)])
