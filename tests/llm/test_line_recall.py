"""Line dedup held against edit similarity alone, without the operator's own fingerprints."""

import random
import re
import time
from collections import defaultdict

from pyspark.sql import functions as F

from railimpact.llm import line_dedup

DOC = "doc_id long, text string, lang string, source string, n_chars long"
SF01 = "/root/testdata/sf0.01"


def edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        left, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            left, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, left + (x != y))
    return row[-1]


def close(a, b):
    return edits(a, b) <= max(len(a), len(b)) // 10


def texts(spark, lines):
    rows = [(i, x, None, None, None) for i, x in enumerate(lines)]
    return {r.doc_id: r.text for r in line_dedup.dedup_lines(spark.createDataFrame(rows, DOC)).collect()}


def test_near_lines_are_found_whatever_their_word_fingerprint(spark):
    r = random.Random(21)
    word = lambda: "".join(r.choice("abcdefghijklmnop") for _ in range(r.randint(3, 7)))
    lines, pairs = [], 0
    while pairs < 120:
        w = [word() for _ in range(r.choice([8, 12, 20, 40]))]
        at = r.randrange(len(w))
        v = [*w[:at], word()[: len(w[at])].ljust(len(w[at]), "q"), *w[at + 1 :]]
        a, b = " ".join(w), " ".join(v)
        if a != b and close(a, b):
            lines += [a, b]
            pairs += 1
    got = texts(spark, lines)
    assert all(got[i] == lines[i] for i in range(0, len(lines), 2))
    assert sum(got[i] == "" for i in range(1, len(lines), 2)) == pairs


def test_verification_is_exact_at_every_length(spark):
    """Lines of which no four words in a row agree and that do not stand word by word under each other."""
    r = random.Random(5)
    rows = []
    for n in (30, 90, 300):
        w = ["".join(r.choice("abcdefghijklmnop") for _ in range(11)) for _ in range(n)]
        rows.append((" ".join(w), " ".join(["q", *[x[:-1] + "z" if i % 3 == 0 else x for i, x in enumerate(w)]]), True))
        rows.append((" ".join(w), " ".join(["q", *[x[:-4] + "zzzz" if i % 3 == 0 else x for i, x in enumerate(w)]]), False))
    near = line_dedup.similar(F.col("x"), F.col("y"), 90)
    got = spark.createDataFrame([(x, y) for x, y, _ in rows], "x string, y string").select("x", "y", near.alias("near")).collect()
    assert [(x.x, x.y, x.near) for x in got] == rows and all(close(x, y) == want for x, y, want in rows[:2])


def test_a_crowded_gram_loses_no_pair(spark):
    r = random.Random(4)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(6))
    shared = "the one passage all of these lines hold"
    lines = []
    for _ in range(40):
        w = [word() for _ in range(14)]
        lines += [shared + " " + " ".join(w), shared + " " + " ".join([*w[:7], word(), *w[8:]])]
    got = texts(spark, lines)
    assert [got[i] == "" for i in range(len(lines))] == [i % 2 == 1 for i in range(len(lines))]


def test_equal_short_lines_keep_their_first(spark):
    lines = ["Home\nabout us\n\nabout it", "HOME\nabout us!\n\n--\nabout it", "home", "\n--\n"]
    assert texts(spark, lines) == {0: lines[0], 1: "\n--", 2: "", 3: "\n--\n"}


def test_short_repeats_of_the_table(spark):
    rows = sorted((r.doc_id, r.text) for r in spark.read.parquet(f"{SF01}/documents.parquet").select("doc_id", "text").where("text IS NOT NULL").collect())
    norm = lambda x: re.sub(r"[\W_]+", " ", x.lower()).strip(" ")
    n = defaultdict(int)
    for _, t in rows:
        for x in map(norm, t.split("\n")):
            n[x] += 0 < len(x) < 20
    out = line_dedup.dedup_lines(spark.read.parquet(f"{SF01}/documents.parquet")).where("text IS NOT NULL").collect()
    left = [x for r in out for x in map(norm, r.text.split("\n")) if 0 < len(x) < 20]
    assert sorted(left) == sorted(x for x, c in n.items() if c) and sum(n.values()) > len(left)


def test_a_passage_said_once_less_often_is_found(spark):
    """Every word stands 20 times in one line and 19 times in the other, and no other line holds as much of it."""
    r = random.Random(8)
    passage = " ".join("".join(r.choice("abcdefghijklmnop") for _ in range(7)) for _ in range(30))
    junk = " ".join([passage.split()[0], *["".join(r.choice("qrstuvwxyz") for _ in range(7)) for _ in range(29)]])
    lines = [" ".join([passage] * 20), " ".join([passage] * 19), " ".join([junk] * 20)]
    assert texts(spark, lines) == {0: lines[0], 1: "", 2: lines[2]}


def test_long_lines_of_one_passage_are_not_measured_whole(spark):
    """One passage 150 times, and with one word changed and one added each time: no run of words stands once in a line."""
    r = random.Random(3)
    word = lambda: "".join(r.choice("abcdefghijklmnop") for _ in range(7))
    w = [word() for _ in range(75)]
    v = [*w[:20], word(), *w[21:50], word(), *w[50:]]
    far = ["".join(r.choice("qrstuvwxyz") for _ in range(7)) if i % 3 == 0 else x for i, x in enumerate(w)]
    rows = [(" ".join(w * 150), " ".join(z * 150)) for z in (v, far)]
    table = spark.createDataFrame(rows, "x string, y string").coalesce(1)
    began = time.time()
    assert [x.near for x in table.select(line_dedup.similar(F.col("x"), F.col("y"), 90).alias("near")).collect()] == [True, False]
    # As a whole, a pair of 90,000 signs costs a minute.
    assert time.time() - began < 30


def test_bounds_never_contradict_the_distance(spark):
    r = random.Random(6)
    rows = []
    for _ in range(60):
        x = "".join(r.choice("etaoin éß,z ") for _ in range(r.choice([0, 1, 30, 90])))
        y = list(x)
        for _ in range(r.randrange(9)):
            at = r.randrange(len(y) + 1)
            y[at : at + r.randrange(3)] = r.choice(["", "q", "ü ", "et"])
        rows.append((x, "".join(y)))
    t = line_dedup._between(F.col("x"), F.col("y"))
    unlike = line_dedup._unlike(line_dedup._letters(F.col("x")), line_dedup._letters(F.col("y")))
    for g in spark.createDataFrame(rows, "x string, y string").select("x", "y", t.alias("t"), unlike.alias("n")).collect():
        assert g.n <= edits(g.x, g.y) == edits(g.t.u, g.t.v)
