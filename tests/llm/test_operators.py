"""Each operator against brute force on small tables, and its defined edge cases."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from railimpact.llm import bpe, components, decontaminate, exact_dedup, line_dedup, ngram_join, pseudonyms, quality, revisits, sharding, toxicity

SF = "/root/testdata/sf0.001"
SF01 = "/root/testdata/sf0.01"
DOC = "doc_id long, text string, lang string, source string, n_chars long, kept string, score string, items string"


def docs(spark, rows):
    """documents with null columns and three further columns whose names clash with results."""
    return spark.createDataFrame([(i, t, None, s, None, "x", "y", "z") for i, t, s in rows], DOC)


def edge_rows():
    long = " ".join(f"word{i % 977}" for i in range(30_000))
    return [(1, None, None), (2, "", "a"), (3, " \t\n", "a"), (4, "one two", "a"), (5, "ONE  two", "b"), (6, long, "b"), (7, long, "b"), (8, "é" * 50, None), (9, "one two three four five six", "c"), (9, "one two three four five six", "c"), (None, "lonely row", "c")]


def closure(ids, links):
    up = {i: i for i in ids}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for a, b in links:
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    return {i: root(i) for i in ids}


def shingles(text, k):
    w = (text or "").encode().lower().split()
    return {tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} if w else set()


def brute_groups(rows, k, percent):
    sets = {i: shingles(t, k) for i, t in rows}
    by = defaultdict(set)
    for i, s in sets.items():
        for x in s:
            by[x].add(i)
    links = []
    for i, s in sets.items():
        seen = {j for x in s for j in by[x] if j > i}
        links += [(i, j) for j in seen if 100 * len(s & sets[j]) >= percent * len(s | sets[j])]
    return sets, links, closure(sets, links)


def near_copies(n, copies, words, change, seed):
    r = random.Random(seed)
    vocab = ["".join(r.choice("abcdefgh") for _ in range(r.randint(2, 7))) for _ in range(400)]
    shared = " ".join(r.choice(vocab) for _ in range(25))
    rows = []
    for _ in range(n):
        base = [r.choice(vocab) for _ in range(r.randint(3, words))]
        for _ in range(r.randint(1, copies)):
            rows.append((len(rows), " ".join(r.choice(vocab) if r.random() < change else w for w in base) + (" " + shared if r.random() < 0.3 else "")))
    return rows


def test_components(spark):
    r = random.Random(5)
    links = [(r.randrange(300), r.randrange(300)) for _ in range(200)] + [(i, i + 1) for i in range(1000, 1060)] + [(7, 7)]
    got = {x.id: x.label for x in components.connected_components(spark.createDataFrame(links, "a long, b long")).collect()}
    want = closure({i for x in links for i in x}, links)
    assert got == {i: want[i] for i in got} and {i for a, b in links if a != b for i in (a, b)} == set(got)
    assert components.connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


@pytest.mark.parametrize("tile,nearest,percent", [(4096, 3, 85), (8, 1, 85), (16, 2, 60)])
def test_ngram_groups_match_brute_force(spark, tile, nearest, percent):
    rows = near_copies(60, 25, 90, 0.015, 3)
    sets, links, want = brute_groups(rows, 4, percent)
    got = ngram_join.ngram_groups(spark.createDataFrame(rows, "doc_id long, text string"), words=4, percent=percent, tile=tile, nearest=nearest).collect()
    assert {r.doc_id: r.component_id for r in got} == want
    assert {r.doc_id: r.n_shingles for r in got} == {i: len(s) for i, s in sets.items()}
    assert len(links) > 100


def test_ngram_groups_on_the_table(spark):
    d = spark.read.parquet(f"{SF01}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in d.select("doc_id", "text").collect()]
    sets, _, want = brute_groups(rows, 4, 85)
    got = ngram_join.ngram_groups(d, words=4, percent=85).collect()
    assert {r.doc_id: (r.component_id, r.n_shingles) for r in got} == {i: (want[i], len(sets[i])) for i in sets}


@pytest.mark.parametrize("tile,percent", [(1024, 85), (8, 60)])
def test_ngram_join_counts_every_link(spark, tile, percent):
    rows = near_copies(40, 30, 90, 0.015, 8)
    _, links, want = brute_groups(rows, 4, percent)
    n = Counter(i for x in links for i in x)
    got = ngram_join.ngram_groups(spark.createDataFrame(rows, "doc_id long, text string"), words=4, percent=percent, tile=tile).collect()
    assert {r.doc_id: (r.component_id, r.n_links) for r in got} == {i: (want[i], n[i]) for i, _ in rows}
    assert max(n.values()) > 15


def test_ngram_edges(spark):
    rows = edge_rows()
    got = ngram_join.ngram_groups(docs(spark, rows), words=4, percent=85).collect()
    assert len(got) == len(rows)
    by = {r.doc_id: (r.n_shingles, r.component_id) for r in got}
    assert [by[i] for i in (1, 2, 3)] == [(0, 1), (0, 2), (0, 3)]
    assert by[4] == (1, 4) and by[5] == (1, 4) and by[7][1] == 6 and by[9] == (3, 9)
    assert by[None] == (1, None)
    assert ngram_join.ngram_groups(docs(spark, rows).where("false")).count() == 0


def test_count_tree_bound_loses_no_pair():
    rng = np.random.default_rng(1)
    n = np.sort(rng.integers(5, 60, 400))
    block = np.repeat(np.array([3, 9]), 200)
    n = np.r_[np.sort(n[:200]), np.sort(n[200:])]
    pts = np.stack([rng.multinomial(k, np.ones(8) / 8) for k in n]).astype(np.int32)
    q, p, bound = ngram_join.CountTree(block, n, pts).search(np.arange(400), 70)
    want = {(i, j) for i in range(400) for j in range(i + 1, 400) if block[i] == block[j] and n[j] * 70 <= 100 * n[i] and np.minimum(pts[i], pts[j]).sum() * 170 >= 70 * (n[i] + n[j])}
    assert set(zip(q.tolist(), p.tolist())) == want


def test_exact_groups(spark):
    rows = edge_rows()
    got = exact_dedup.exact_groups(docs(spark, rows)).collect()
    texts = [(i, re.sub(r"[\x20\x09-\x0D]+", " ", t or "")) for i, t, _ in rows]
    group = defaultdict(list)
    for i, t in texts:
        group[t].append(i)
    want = sorted((str(i), str(min((j for j in group[t] if j is not None), default=None)), len(group[t]), hashlib.sha256(t.encode()).hexdigest()) for i, t in texts)
    assert sorted((str(r.doc_id), str(r.keep_id), r.group_size, r.text_sha256) for r in got) == want
    assert {r.doc_id for r in got if r.kept} == {1, 3, 4, 5, 6, 8, 9}
    assert exact_dedup.exact_groups(docs(spark, rows).where("false")).count() == 0


def test_exact_groups_through_small_indexes(spark):
    r = random.Random(21)
    rows = [(i, r.choice(["a b", "a  b", "c", "", None, f"t{i % 50}"]), "s") for i in r.sample(range(900), 600)]
    group = defaultdict(list)
    for i, t, _ in rows:
        group[re.sub(" +", " ", t or "")].append(i)
    want = {i: (min(g), len(g), i == min(g)) for g in group.values() for i in g}
    for buckets, most in ((1, 5), (7, 1), (3, 100_000)):
        got = exact_dedup.exact_groups(docs(spark, rows).repartition(5), buckets, most).collect()
        assert {x.doc_id: (x.keep_id, x.group_size, x.kept) for x in got} == want and len(got) == len(rows)


def test_equal_fingerprints_are_told_apart_by_content():
    """Keys with the same seats and fingerprint: only the content behind a hit makes a copy."""
    import pyarrow as pa

    r = random.Random(22)
    keys = [bytes(8) + hashlib.sha256(bytes([i])).digest() for i in range(40)]
    index = exact_dedup.CuckooIndex(4)
    assert all(index.insert(k) for k in keys[:8]) and index.may_hold(keys[20]) and keys[20] not in index
    few = keys[:8]
    rows = [(r.choice(few), r.choice([None, *range(100)]), 1) for _ in range(500)]
    batch = pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows), (pa.binary(), pa.int64(), pa.int64()))], ["key", "keep_id", "n"])
    got = {x["key"]: (x["keep_id"], x["group_size"]) for b in exact_dedup._indexed()(iter([batch])) for x in b.to_pylist()}
    assert got == {k: (min(d for j, d, _ in rows if j == k and d is not None), sum(j == k for j, _, _ in rows)) for k in few}


def test_cuckoo_index_against_a_set():
    r, index, live = random.Random(2), exact_dedup.CuckooIndex(4), set()
    keys = [hashlib.sha256(bytes([i % 256, i // 256])).digest() for i in range(3000)]
    for _ in range(20_000):
        k = r.choice(keys)
        if r.random() < 0.6:
            assert index.insert(k) == (k not in live)
            live.add(k)
        else:
            assert index.delete(k) == (k in live)
            live.discard(k)
    assert index.resizes and len(index) == len(live)
    assert all((k in index) == (k in live) for k in keys)
    assert all(index.may_hold(k) for k in live)


def held_out_quality(spark, scored, column, sf=SF01):
    labels = {r.doc_id: r[column] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    rows = [(r.score, labels[r.doc_id]) for r in scored.where("held_out").collect() if r.doc_id in labels]
    pos, neg = [s for s, y in rows if y], [s for s, y in rows if not y]
    return np.mean([(p > q) + 0.5 * (p == q) for p in pos for q in neg]), np.mean([(s >= 0.5) == bool(y) for s, y in rows])


def test_toxicity_on_held_out_rows(spark):
    # The smallest table with enough labels of both kinds to learn all four languages from.
    sf = "/root/testdata/sf0.1"
    d, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = toxicity.train_toxicity(d, labels)
    out = toxicity.score_toxicity(d, model)
    auc, right = held_out_quality(spark, out, "toxic", sf)
    assert auc > 0.96 and right > 0.94
    want = {r.doc_id: zlib.crc32(str(r.doc_id).encode()) % 5 == 0 for r in d.select("doc_id").collect()}
    assert {r.doc_id: r.held_out for r in out.collect()} == want
    rarity, values, bias = model.flat()
    score = toxicity.Scorer(rarity, values, bias, model.p)
    plain = "the table was set and the rain went on for hours by the sea"
    assert score(plain + " you idiiot and worthlesss") > score(plain)
    edge = toxicity.score_toxicity(docs(spark, edge_rows()), model).collect()
    assert len(edge) == len(edge_rows()) and all(0 <= r.score <= 1 for r in edge)
    none = toxicity.train_toxicity(docs(spark, edge_rows()), labels.where("false"))
    assert {round(r.score, 6) for r in toxicity.score_toxicity(docs(spark, edge_rows()), none).collect()} == {0.5}


def test_quality_on_held_out_rows(spark):
    d, labels = spark.read.parquet(f"{SF01}/documents.parquet"), spark.read.parquet(f"{SF01}/labels.parquet")
    model = quality.train_quality(d, labels)
    auc, right = held_out_quality(spark, quality.score_quality(d, model), "quality")
    assert auc > 0.97 and right > 0.95
    edge = quality.score_quality(docs(spark, edge_rows()), model).collect()
    assert len(edge) == len(edge_rows()) and all(0 <= r.score <= 1 for r in edge)
    none = quality.train_quality(docs(spark, edge_rows()), labels.where("false"))
    assert {round(r.score, 6) for r in quality.score_quality(docs(spark, edge_rows()), none).collect()} == {0.5}


def test_flat_trees_equal_a_walk():
    rng = np.random.default_rng(4)
    x = rng.normal(size=(500, 4))
    y = ((x[:, 0] > 0) ^ (x[:, 2] > 0.5)).astype(float)
    m = quality.boost(x, y, quality.BoostParams(trees=15, depth=3))
    assert ((m.scores(x) >= 0.5) == y).mean() > 0.95
    for row, got in zip(x[:40], m.logits(x[:40])):
        total = m.base
        for f, t, v in zip(m.feature, m.threshold, m.value):
            at = 0
            while at < len(f):
                at = 2 * at + 1 + (row[f[at]] > t[at])
            total += v[at - len(f)]
        assert abs(total - got) < 1e-9


def brute_hits(bench, text):
    """Every window of every item's size, and whole texts shorter than an item, on exact similarity alone."""
    words = decontaminate._words(text)
    h = bench.hasher.hashes(words)
    out = {}
    for j, (i, n) in enumerate(zip(bench.ids, bench.size)):
        for a in range(max(len(words) - n, 0) + 1 if words else 0):
            s = bench.similarity(decontaminate.windows(h[a : a + n], bench.k), j)
            if s * 100 >= bench.percent:
                out[int(i)] = max(out.get(int(i), 0), s)
    return out


def test_decontamination_against_brute_force(spark):
    r = random.Random(8)
    vocab = [f"w{i}" for i in range(500)]
    items = [(i, " ".join(r.choice(vocab) for _ in range(r.randint(15, 60)))) for i in range(25)] + [(90, "tiny item"), (91, None), (92, "")]
    rows = []
    for d in range(60):
        w = [r.choice(vocab) for _ in range(r.randint(0, 150))]
        if d % 2:
            part = items[d % 25][1].split()
            if d % 3 == 0:
                part[r.randrange(len(part))] = "changed"
            if d % 5 == 0:
                part = part[: len(part) // 2]
            w[len(w) // 2 : len(w) // 2] = part
        rows.append((d, " ".join(w).upper() if d % 7 == 0 else ", ".join(w), None))
    rows += [(100, "so a TINY item, here", None), (101, None, None), (102, "", None)]
    bench = spark.createDataFrame(items, "item_id long, text string")
    b = decontaminate.Benchmark(items, 5, 80)
    want = {i: sorted(brute_hits(b, t)) for i, t, _ in rows}
    for most in (1000, 7):
        got = {x.doc_id: sorted(x["items"]) for x in decontaminate.contaminated(docs(spark, rows), bench, max_items=most).collect()}
        assert got == want
    assert sum(map(bool, want.values())) > 20 and want[100] == [90]
    short = [(i, " ".join(t.split()[:-1]), None) for i, t in items if t and len(t.split()) >= 40]
    for size in (1 << 28, 400):
        got = {x.doc_id: (sorted(x["items"]), x.doc_items, x["doc_similarity"]) for x in decontaminate.contaminated(docs(spark, short).withColumn("similarity", F.lit("q")), bench, max_bytes=size, keep=("items", "similarity")).collect()}
        assert len(short) > 4 and got == {i: ([i], "z", "q") for i, _, _ in short} and all(i in brute_hits(b, t) for i, t, _ in short)
    assert [x["items"] for x in decontaminate.contaminated(docs(spark, rows).where("doc_id = 1"), bench.where("false")).collect()] == [[]]


def test_hamming_blocks_find_all_within_radius():
    rng = np.random.default_rng(3)
    a = rng.integers(0, 2**63, 300, dtype=np.uint64)
    q = a[:200] ^ np.bitwise_or.reduce(np.uint64(1) << rng.integers(0, 64, (200, 14)).astype(np.uint64), axis=1)
    x, y = decontaminate.HammingBlocks(a).within(q)
    want = {(i, j) for i in range(200) for j in range(300) if bin(int(q[i] ^ a[j])).count("1") <= decontaminate.RADIUS}
    assert set(zip(x.tolist(), y.tolist())) == want and len(want) >= 200


def test_feistel_is_a_permutation():
    for size in (1, 2, 7, 100, 1000):
        f = pseudonyms.Feistel(b"k", "t", size)
        image = [f.seal(i) for i in range(size)]
        assert sorted(image) == list(range(size)) and [f.open(i) for i in image] == list(range(size))


def test_pseudonyms_keep_formats_and_links(spark):
    text = "card 4012888888881881 or 4012-8888-8888-1881, not 4012888888881882; call +1 (713) 555-8702 or 713-555-8702; at 59.17.83.155 not 300.1.1.1; b. 1987-03-14 or 14.03.1987 not 1987-13-40; a.b7@mail.example.com; 078-05-1120; password=b7db7aa4a5fcc78305 DE89 3704 0044 0532 0130 00"
    p = pseudonyms.Pseudonymiser(b"secret")
    new, found = p.text(text)
    kinds = {k: [(a, b) for kk, a, b in found if kk == k] for k in pseudonyms.KINDS}
    assert {k: len(v) for k, v in kinds.items()} == {"email": 1, "secret": 1, "iban": 1, "date": 2, "ipv4": 1, "ssn": 1, "phone": 2, "card": 2}
    digits = lambda s: re.sub(r"\D", "", s)
    assert digits(kinds["card"][0][1]) == digits(kinds["card"][1][1]) and pseudonyms.luhn(digits(kinds["card"][0][1])) == 0
    assert digits(kinds["phone"][0][1])[-10:] == digits(kinds["phone"][1][1])
    y, d = kinds["date"][0][1], kinds["date"][1][1]
    assert y.split("-") == d.split(".")[::-1]
    assert all(re.sub(r"\w", "0", a) == re.sub(r"\w", "0", b) and a != b for k, v in kinds.items() if k not in ("ipv4",) for a, b in v)
    assert "4012888888881882" in new and "300.1.1.1" in new and "1987-13-40" in new
    assert p.text(new)[1] and pseudonyms.Pseudonymiser(b"other").text(text)[0] != new and p.text(None) == (None, [])
    out = pseudonyms.pseudonymised(docs(spark, edge_rows() + [(50, text, None)]), b"secret").collect()
    by = {r.doc_id: r for r in out}
    assert by[50].text == new and by[1].text is None and by[2].text == "" and by[6].n_values == 0 and by[50].kinds["card"] == 2


def test_revisits_against_a_plain_search(spark):
    r = random.Random(6)
    url = lambda k, i: [f"http://www.Site.org/{k}/?utm_source=x", f"https://site.org/{k}#top", f"site.org:80/{k}/?ref=a", f"http://m.site.org/{k}"][i % 4]
    rows = [(i, r.randrange(4000), url(r.randrange(6), i), r.choice(["response", "revisit"]), r.choice(["a", "b", None]), r.choice(["x", None]), {"etag": str(i), "server": "s", "body": str(i)}) for i in range(400)]
    rows += [(900, 5, None, "revisit", None, None, None), (901, 5, "", "revisit", None, None, None), (902, 5, "http://nowhere/", "revisit", "a", None, None)]
    df = spark.createDataFrame(rows, "record_id long, ts long, url string, kind string, etag string, digest string, headers map<string,string>")
    got = {x.record_id: x for x in revisits.resolve_revisits(df, span=256).collect()}
    canon = {x.record_id: x.c for x in df.select("record_id", revisits.canonical_url(F.col("url")).alias("c")).collect()}
    assert len({canon[i] for i in range(400)}) == 6
    for i, ts, _, kind, etag, digest, headers in rows:
        if kind != "revisit":
            continue
        earlier = [x for x in rows if x[3] == "response" and canon[i] is not None and canon[x[0]] == canon[i] and x[1] < ts]
        best = max(earlier, key=lambda x: (x[1], x[0]), default=None)
        if best is None:
            assert (got[i].status, got[i].resolved_id) == ("orphan", None)
            continue
        agree = etag == best[4] if etag and best[4] else digest == best[5] if digest and best[5] else True
        assert (got[i].resolved_id, got[i].status) == (best[0], "resolved" if agree else "validator_mismatch")
        if agree:
            assert got[i].headers == {"etag": str(i), "server": "s", "body": str(best[0])}
    assert revisits.resolve_revisits(df.where("false")).count() == 0
    twice = revisits.resolve_revisits(df.union(df), span=256).collect()
    assert len(twice) == 2 * len(got) and all(x == got[x.record_id] for x in twice)


def close_pairs(lines, percent):
    """Indices of lines within the edit similarity, all pairs compared; signs become single bytes for the distance.

    Lines of 1,500 characters or more are only measured if they hold half of each other's words, for time.
    """
    import duckdb
    import pandas as pd

    signs = {c: chr(33 + i) for i, c in enumerate(sorted({c for x in lines for c in x}))}
    assert len(signs) < 94
    coded = ["".join(signs[c] for c in x) for x in lines]
    within = f"levenshtein(a.x, b.x) <= (100 - {percent}) * greatest(length(a.x), length(b.x)) // 100"
    short = pd.DataFrame([(i, x) for i, x in enumerate(coded) if len(x) < 1500], columns=["i", "x"])  # noqa: F841
    found = duckdb.sql(f"SELECT a.i, b.i FROM short a JOIN short b ON a.i < b.i AND 100 * least(length(a.x), length(b.x)) >= {percent} * greatest(length(a.x), length(b.x)) WHERE {within}").fetchall()
    rest = [(i, j) for i in range(len(lines)) for j in range(i) if max(len(lines[i]), len(lines[j])) >= 1500 and 100 * min(len(lines[i]), len(lines[j])) >= percent * max(len(lines[i]), len(lines[j]))]
    words = {i: set(lines[i].split()) for p in rest for i in p}
    for i, j in rest:
        if 2 * len(words[i] & words[j]) >= max(len(words[i]), len(words[j])):
            pair = pd.DataFrame([(coded[i], coded[j])], columns=["x", "y"])  # noqa: F841
            if duckdb.sql("SELECT levenshtein(x, y) FROM pair").fetchone()[0] <= (100 - percent) * max(len(lines[i]), len(lines[j])) // 100:
                found.append((i, j))
    return found


def brute_lines(rows, percent, min_chars):
    """Texts less repeated lines, by edit similarity alone, with a normaliser of its own."""
    norm = lambda x: re.sub(r"[\W_]+", " ", x.lower()).strip(" ")
    at = [(i, p, norm(x)) for i, t in rows if t is not None for p, x in enumerate(t.split("\n"))]
    at = [x for x in at if x[2]]
    lines = sorted({x[2] for x in at})
    long = [i for i, x in enumerate(lines) if len(x) >= min_chars]
    links = [(long[i], long[j]) for i, j in close_pairs([lines[i] for i in long], percent)]
    label = closure(range(len(lines)), links)
    number = {x: i for i, x in enumerate(lines)}
    first = {}
    for i, p, x in at:
        k = label[number[x]]
        first[k] = min(first.get(k, (i, p)), (i, p))
    gone = {(i, p) for i, p, x in at if first[label[number[x]]] != (i, p)}
    return {i: None if t is None else "\n".join(x for p, x in enumerate(t.split("\n")) if (i, p) not in gone) for i, t in rows}, len(links)


def test_line_dedup_against_brute_force(spark):
    r = random.Random(12)
    vocab = ["".join(r.choice("abcdefgh") for _ in range(r.randint(2, 8))) for _ in range(300)]
    base = [" ".join(r.choice(vocab) for _ in range(r.randint(2, 40))) for _ in range(40)]
    rows = []
    for d in range(60):
        lines = []
        for _ in range(r.randint(0, 6)):
            w = r.choice(base).split()
            if r.random() < 0.5:
                w[r.randrange(len(w))] = r.choice(vocab)
            lines.append(("  " if r.random() < 0.3 else " ").join(w).title() if r.random() < 0.2 else " ".join(w))
        rows.append((d, "\n".join(lines)))
    rows += [(70, None), (71, "\n\n  \n"), (72, base[0] + "\r"), (73, "Short")]
    want, links = brute_lines(rows, 90, 20)
    got = line_dedup.dedup_lines(docs(spark, [(i, t, None) for i, t in rows])).collect()
    assert {x.doc_id: x.text for x in got} == want and links > 10
    assert all(x.kept == "x" and x.n_removed == (x.n_lines - len(want[x.doc_id].split("\n")) if x.n_removed and want[x.doc_id] else x.n_removed) for x in got)
    assert line_dedup.dedup_lines(docs(spark, [(1, "a", None)]).where("false")).count() == 0
    assert len(line_dedup.dedup_lines(docs(spark, edge_rows())).collect()) == len(edge_rows())


def test_line_dedup_stays_native(spark):
    plan = line_dedup.dedup_lines(spark.read.parquet(f"{SF}/documents.parquet"))._jdf.queryExecution().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


def test_line_dedup_keeps_columns_of_any_name(spark):
    text = "one line of some length here\nmore"
    names = ["doc_id", "text", "row", "doc", "body", "places", "line_key", "gone_doc", "a.b", "n_lines"]
    rows = [(i, text, "r", 5, 6, "p", 7, 8, "dot", 99) for i in (1, 2)]
    got = line_dedup.dedup_lines(spark.createDataFrame(rows, names))
    assert got.columns == [*names[:-1], "n_lines", "n_removed"]
    assert sorted(map(tuple, got.collect())) == [(1, text, "r", 5, 6, "p", 7, 8, "dot", 2, 0), (2, "", "r", 5, 6, "p", 7, 8, "dot", 2, 2)]


def test_shards_match_the_mixture(spark):
    rows = [(i, "x" * (i % 50) if i % 9 else None, ["hot", "hot", "hot", "a", None, "b"][i % 6]) for i in range(1003)] + [(5, "again", "a"), (None, "n", "b")]
    out = sharding.interleaved_shards(docs(spark, rows), cells=64).collect()
    assert len(out) == len(rows)
    counts = pd.Series([r.shard for r in out]).value_counts()
    assert sorted(counts.index) == list(range(8)) and counts.max() - counts.min() <= 1
    for s in range(8):
        assert sorted(r.slot for r in out if r.shard == s) == list(range(counts[s]))
    for source in ("hot", "a", None, "b"):
        per = [sum(r.source == source for r in out if r.shard == s) for s in range(8)]
        assert max(per) - min(per) <= 2
    size = {(r.doc_id, r.size, r.text_crc32) for r in out}
    assert {(i, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t, _ in rows} == size
    place = lambda df: sorted((str(r.doc_id), r.size, r.shard, r.slot) for r in df.collect())
    assert place(sharding.interleaved_shards(docs(spark, rows), cells=8)) == place(sharding.interleaved_shards(docs(spark, rows).repartition(5), cells=256))
    assert sharding.interleaved_shards(docs(spark, rows).where("false")).count() == 0
    assert [r.shard for r in sharding.interleaved_shards(docs(spark, rows[:1])).collect()] == [7]


def encoder():
    public = pytest.importorskip("railimpact._tokenizer_assets")
    tiktoken = pytest.importorskip("tiktoken")
    ranks = bpe.parse_ranks(open(public.path("byte_bpe_50k.tiktoken"), "rb").read())
    return bpe.PrefixBPE(ranks, public.PATTERN), tiktoken.Encoding("own", pat_str=public.PATTERN, mergeable_ranks=ranks, special_tokens={}), public


def test_bpe_equals_the_library():
    own, theirs, _ = encoder()
    r = random.Random(1)
    texts = ["", " ", "a" * 700, "\n\n  \t x", "naïve café 漢字 🙂" * 3, "1234567890" * 20, "!!!???...   ---"] + ["".join(r.choice(" aeiotnshr'\n\té漢🙂0Z.,") for _ in range(r.randint(1, 120))) for _ in range(400)]
    for t in texts:
        assert own.encode(t) == theirs.encode_ordinary(t), t
        assert own.decode(own.encode(t)).decode() == t


def test_bpe_appends_and_edits():
    own, _, _ = encoder()
    r = random.Random(9)
    data = bytes(r.choice(b"abcdething ") for _ in range(600))
    kept = bpe.EditableEncoding(own, data[:100])
    for i in range(100, 600, 50):
        kept.append(data[i : i + 50])
        assert kept.ids() == own.encode_bytes(data[: i + 50])
    for _ in range(30):
        a = r.randrange(len(data))
        b = min(len(data), a + r.randrange(6))
        by = bytes(r.choice(b"xyz ing") for _ in range(r.randrange(6)))
        data = data[:a] + by + data[b:]
        work = kept.replace(a, b, by)
        assert kept.ids() == own.encode_bytes(data) and kept.data == data and work <= len(data)


def test_bpe_documents(spark):
    own, theirs, public = encoder()
    rows = edge_rows()
    out = bpe.encode_documents(docs(spark, rows), public.path("byte_bpe_50k.tiktoken"), public.PATTERN, with_ids=True).collect()
    want = sorted((str(i), theirs.encode_ordinary(t or ""), hashlib.sha256((t or "").encode()).hexdigest()) for i, t, _ in rows)
    assert sorted((str(r.doc_id), list(r.ids), r.decoded_sha256) for r in out) == want
    for r in out:
        assert r.n_tokens == len(r.ids) and r.ids_sha256 == hashlib.sha256(np.array(r.ids, dtype="<u4").tobytes()).hexdigest()


def test_pipeline_against_its_parts(spark, tmp_path):
    import corpus_pipeline as cp

    d = spark.read.parquet(f"{SF}/documents.parquet")
    columns = d.columns
    model = quality.train_quality(d, spark.read.parquet(f"{SF}/labels.parquet"))
    cur = d
    for i, (name, stage) in enumerate(cp.STAGES):
        before = {r.doc_id: r.text for r in cur.select("doc_id", "text").collect()} if "text" in cur.columns else {}
        stage(spark, cur, SF).write.parquet(str(tmp_path / str(i)))
        cur = spark.read.parquet(str(tmp_path / str(i)))
        if i < 4:
            assert cur.columns == columns
            after = {r.doc_id: r.text for r in cur.select("doc_id", "text").collect()}
        if i == 0:
            assert set(after) == {k for k, t in before.items() if model.scores(quality.statistics(t)[None])[0] >= 0.5}
        if i == 1:
            want, _ = brute_lines(sorted(before.items()), 90, 20)
            assert after == {k: t for k, t in want.items() if t == before[k] or t.strip(" ")}
        if i == 2:
            _, _, label = brute_groups(sorted(before.items()), 5, 80)
            assert set(after) == {k for k in before if label[k] == k}
        if i == 3:
            items = [(r.item_id, r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
            b = decontaminate.Benchmark(items, 5, 80)
            assert set(after) == {k for k, t in before.items() if not b.hits(t)}
    assert sorted(r.doc_id for r in cp.run(spark, SF).select("doc_id").collect()) == sorted(r.doc_id for r in cur.collect())


def test_pipeline_on_odd_tables(spark):
    """Nulls, empty and very long texts, repeated rows and names of results: stages lose only what they decide on."""
    import corpus_pipeline as cp

    clash = ["score", "held_out", "predicted", "items", "similarity", "row", "_id", "a.b"]
    d = docs(spark, edge_rows() + [(20, " ".join(f"other{i}" for i in range(50)), "d"), (20, " ".join(f"word{i % 977}" for i in range(30_000)), "d")])
    for c in clash:
        d = d.drop(c) if "." not in c else d
        d = d.withColumn(c, F.lit("held"))
    rows = sorted(map(str, (tuple(r) for r in d.collect())))
    for name, stage in cp.STAGES[:-1]:
        out = stage(spark, d, SF)
        assert out.columns == d.columns, name
        got = [tuple(r) for r in out.collect()]
        if name != "line dedup":
            assert set(map(str, got)) <= set(rows), name
        if name == "n-gram Jaccard join":
            ids = sorted(str(r[0]) for r in got)
            assert ids == sorted(["1", "2", "3", "4", "6", "8", "9", "9", "20", "20", "None"])
        if name == "benchmark decontamination":
            assert sorted(map(str, got)) == rows
        assert stage(spark, d.where("false"), SF).count() == 0
    assert cp.STAGES[-1][1](spark, d, SF).count() == len(rows)


@pytest.mark.parametrize("name", ["op2_exact_dedup", "op6_warc_revisits"])
def test_oracles(spark, name):
    import duckdb

    from railimpact.llm.queries import ORACLES, QUERIES

    con = duckdb.connect()
    for t in ("documents", "pages"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF01}/{t}.parquet'")
    found = con.execute(ORACLES[name])
    cols = [c[0] for c in found.description]
    want = found.fetchall()
    got = QUERIES[name](spark, SF01)
    assert sorted(cols) == sorted(got.columns)
    assert sorted(map(str, map(tuple, got.select(*cols).collect()))) == sorted(map(str, want))
