"""Fuzzy line dedup in DataFrame operations only.

Lines are normalised (lower case, each run of other signs than letters and digits to one blank, trimmed).  A
line's fingerprint is a SimHash whose votes stay in blocks: every word has a 64-bit hash and votes only in the
block that its hash names, and a block keeps its votes whole (a hash of its different words) instead of their
signs.  An edited word then moves at most two blocks, where in a plain SimHash it moves bits all over: of B
blocks, B - 2w stay equal after w replaced words, so by the pigeonhole principle two lines meet in a block while
2w < B, and beyond that as long as some block has been spared.  README gives the measured recall on edit
similarity, and that of the plain SimHash.

The number of blocks goes by the number of words (TIERS); neighbouring tiers overlap, so a line that gains or
loses words still meets its copy.  Short lines take pairs of blocks, and the shortest their words less one.
Blocks of fewer than LEAST_WORDS different words make no key.

Candidates are verified by edit similarity; connected lines, like equal ones, are one group, and a group keeps
its first occurrence by (doc_id, text hash, place).

Defined cases: null text stays null, empty text stays empty; blank lines are always kept; lines of fewer than
`min_chars` characters repeat only when equal; rows equal in doc_id and text are one document (they keep the same
lines); a null doc_id comes before all others; further columns ride along, whatever their names, but for n_lines
and n_removed, which the result's own replace; a text without a removed line is returned as it was; empty in,
empty out.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .components import connected_components
from .storage import dropped, staged, tidied

LEAST_WORDS = 3
#: Lines up to so many words are compared by their words less one.
FEW_WORDS = 13
#: (fewest words, most words, blocks, blocks to a key).
TIERS = ((8, 24, 5, 2), (14, 55, 4, 1), (45, 250, 8, 1), (220, 1 << 31, 32, 1))
#: A bitmap of fixed size (65,536 words of 64 bits) thins a second reading of the lines.
BITMAP = 1 << 22
TILE = 1024
#: Lists of more than CROWD members are compared with HUBS of them before they are compared among themselves.
HUBS, CROWD = 3, 64
#: Words to a run of verification; a piece over PIECE characters is not measured before the whole line is.
RUN, PIECE = 4, 1000
#: Lines of up to so many characters are measured whole at once: where most pairs are similar, and where most are not.
WHOLE = (256, 1000)
#: Lines over LONG characters are also compared share by share, of up to SHARE characters.
LONG, SHARE = 2000, 512
#: Signs that are counted by themselves before lines are measured.
LETTERS = " etaoinshrdlucmfwypvbgkqjxzéè"


def lines_of(text: Column) -> Column:
    """Normalised lines by place."""
    plain = F.regexp_replace(F.lower(text), r"[^\p{L}\p{N}\n]+", " ")
    return F.transform(F.split(plain, "\n"), lambda x: F.trim(x))


def line_table(docs: DataFrame) -> DataFrame:
    """Per occurrence of a line that is not blank: doc, body, place, line_key, chars, line."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc"), F.col("text").cast("string").alias("text")).where("text IS NOT NULL")
    rows = rows.select("doc", F.xxhash64("text").alias("body"), F.posexplode(lines_of(F.col("text"))).alias("place", "line"))
    return rows.where("line <> ''").select("doc", "body", "place", F.xxhash64("line").alias("line_key"), F.length("line").alias("chars"), "line")


def _bounds(blocks: int) -> list[Column]:
    """Bounds that cut the range of a 64-bit hash into equal parts, both ends included."""
    return [F.lit(min(i * (1 << 64) // blocks - (1 << 63), (1 << 63) - 1)).cast("bigint") for i in range(blocks + 1)]


def keyed(lines: DataFrame) -> DataFrame:
    """(key, a, ca) for every key of distinct lines(line_key, chars, line).

    A word's block is a range of its hash.  The different hashes are sorted with the blocks' bounds among them, so
    each block is one slice and its key minds neither the order of words nor how often they stand; no function is
    called word by word but the hash.  A line that says few words many times takes the tiers of both numbers.
    """
    rows = lines.select(F.col("line_key").alias("a"), F.col("chars").alias("ca"), F.transform(F.split("line", " "), lambda w: F.xxhash64(w)).alias("words"))
    rows = rows.select("a", "ca", "words", F.array_distinct("words").alias("kinds")).withColumns({"n": F.size("words"), "kind_count": F.size("kinds")})
    on = [F.col("n").between(low, high) | F.col("kind_count").between(low, high) for low, high, _, _ in TIERS]
    each = [(f"s{t}", f"p{t}", f"h{t}", *tier) for t, tier in enumerate(TIERS)]

    def positions(s: str, blocks: int) -> Column:
        return F.array(*[F.array_position(s, bound).cast("int") for bound in _bounds(blocks)])

    def block_keys(s: str, p: str, blocks: int, together: int) -> Column:
        start = [F.get(p, F.lit(i)) for i in range(blocks + 1)]
        size = [start[i + 1] - start[i] - 1 for i in range(blocks)]
        part = [F.slice(s, start[i] + 1, size[i]) for i in range(blocks)]
        chosen = list(combinations(range(blocks), together))
        return F.array(*[F.when(sum((size[i] for i in c), F.lit(0)) >= LEAST_WORDS, F.xxhash64(F.lit(blocks), *[part[i] for i in c])) for c in chosen])

    # Every word less, or none, whatever their order: the exclusive or of the others' hashes.
    few, nothing = F.col("n") <= FEW_WORDS, F.lit(0).cast("bigint")
    total = F.when(few, F.aggregate("words", nothing, lambda s, w: s.bitwiseXOR(w))).alias("total")
    less = F.when(few, F.transform(F.concat("words", F.array(nothing)), lambda w: F.col("total").bitwiseXOR(w))).alias("less")
    rows = rows.select("a", "ca", "n", "kind_count", "words", total, *[F.when(o, F.sort_array(F.concat("kinds", F.array(*_bounds(b))))).alias(s) for o, (s, _, _, _, _, b, _) in zip(on, each)])
    # Both steps hold a function with a lambda, so Spark cuts their code into methods that the JVM compiles.
    rows = rows.select("a", "ca", "n", "kind_count", less, *[s for s, *_ in each], *[F.when(o, positions(s, b)).alias(p) for o, (s, p, _, _, _, b, _) in zip(on, each)])
    less_one = F.transform("less", lambda w: F.xxhash64(w)).alias("less_one")
    rows = rows.select("a", "ca", less_one, *[F.when(o, block_keys(s, p, b, k)).alias(h) for o, (s, p, h, _, _, b, k) in zip(on, each)])
    none = F.array().cast("array<bigint>")
    keys = F.array_distinct(F.concat(*[F.coalesce(c, none) for c in ("less_one", *[h for _, _, h, *_ in each])]))
    return rows.select(F.explode(keys).alias("key"), "a", "ca").where("key IS NOT NULL")


def _bitmap(ids: DataFrame) -> DataFrame:
    """(word, bits) over the ids' hashes: BITMAP bits whatever the number of ids, so it can be broadcast."""
    bit = F.expr("shiftleft(1L, cast(pmod(line_key, 64) as int))")
    return ids.groupBy(F.shiftright(F.pmod("line_key", F.lit(BITMAP)), 6).alias("word")).agg(F.bit_or(bit).alias("bits"))


def _marked(lines: DataFrame, ids: DataFrame) -> DataFrame:
    """lines with `marked`: false only for lines that are surely not among ids(line_key)."""
    word = F.shiftright(F.pmod("line_key", F.lit(BITMAP)), 6)
    hit = F.expr("coalesce((shiftright(bits, cast(pmod(line_key, 64) as int)) & 1L) = 1L, false)")
    return lines.withColumn("word", word).join(F.broadcast(_bitmap(ids)), "word", "left").withColumn("marked", hit).drop("word", "bits")


def _one_each(lines: DataFrame, repeated: DataFrame) -> DataFrame:
    """(line_key, chars, line) once a line; only lines that may repeat are exchanged."""
    rows = _marked(lines.select("line_key", "chars", "line"), repeated)
    many = rows.where("marked").groupBy("line_key").agg(F.first("chars").alias("chars"), F.first("line").alias("line"))
    return rows.where("NOT marked").select("line_key", "chars", "line").unionByName(many)


def _let(value: Column, f) -> Column:
    """f(value) with value computed once."""
    return F.element_at(F.transform(F.array(value), f), 1)


def _twice(parts: Column) -> Column:
    return _let(F.sort_array(parts), lambda s: F.filter(s, lambda v, i: v == F.get(s, i - 1)))


def _between(x: Column, y: Column) -> Column:
    """(u, v): what is left of two lines without the start and the end that both share; their distance stays."""
    nx, ny = F.length(x), F.length(y)
    steps = F.array(*[F.lit(1 << i) for i in range(16, -1, -1)])

    def grown(limit: Column, part) -> Column:
        return F.aggregate(steps, F.lit(0), lambda n, s: F.when((n + s <= limit) & (part(x, nx, n, s) == part(y, ny, n, s)), n + s).otherwise(n))

    head = grown(F.least(nx, ny), lambda line, _, n, s: F.substr(line, n + 1, s))

    def cut(p: Column) -> Column:
        tail = grown(F.least(nx, ny) - p, lambda line, size, n, s: F.substr(line, size - n - s + 1, s))
        return _let(tail, lambda q: F.struct(F.substr(x, p + 1, nx - p - q).alias("u"), F.substr(y, p + 1, ny - p - q).alias("v")))

    return _let(head, cut)


def _letters(line: Column) -> Column:
    """How often each sign of LETTERS stands in a line, and all others together."""
    counts = F.array(*[F.size(F.split(line, c)) - 1 for c in LETTERS])
    return _let(counts, lambda n: F.concat(n, F.array(F.length(line) - F.aggregate(n, F.lit(0), lambda s, e: s + e))))


def _unlike(p: Column, q: Column) -> Column:
    """No more than the distance of lines with these _letters: the signs that one of them has and the other lacks."""
    more = lambda v, w: F.aggregate(F.zip_with(v, w, lambda i, j: F.greatest(i - j, F.lit(0))), F.lit(0), lambda s, e: s + e)
    return F.greatest(more(p, q), more(q, p))


def _most(x: Column, y: Column, percent: int) -> Column:
    """The greatest distance of similar lines."""
    return F.floor(F.lit(100 - percent) * F.greatest(F.length(x), F.length(y)) / 100).cast("int")


def similar(x: Column, y: Column, percent: int) -> Column:
    """Whether two lines' edit similarity is percent or more, exactly.  Lines over LONG lose the ends that both share."""
    most = _most(x, y, percent)
    long = F.greatest(F.length(x), F.length(y)) > LONG
    return F.when(long, _let(_between(x, y), lambda t: _within(t.getField("u"), t.getField("v"), most))).otherwise(_within(x, y, most))


def _within(x: Column, y: Column, most: Column) -> Column:
    """Whether two lines' edit distance is `most` or less, exactly.

    Three sums that never understate the distance accept most pairs cheaply: of the words' distances, place by place;
    where the runs of RUN words that stand once in both lines come in the same order, of the distances of the pieces
    between them; and of lines over LONG characters, which may say one passage many times, of the distances of equal
    shares.  None rejects.  Such long lines whose letters' counts differ by more than `most` are rejected, and all else
    is compared as a whole, whatever its length.
    """
    runs = lambda w: F.transform(w, lambda v, i: F.xxhash64(v, *[F.get(w, i + j) for j in range(1, RUN)]))
    total = lambda parts: F.aggregate(parts, F.lit(0), lambda s, e: s + e)

    def pieces(w: Column, t: Column, own: Column) -> Column:
        cut = lambda v, i: F.when(F.array_contains(own, F.get(t, i)), v).otherwise(F.concat(F.lit("\n"), v))
        return F.split(F.array_join(F.transform(w, cut), " "), "\n")

    def apart(p: Column, q: Column) -> Column:
        longer = F.greatest(F.length(p), F.length(q))
        # A word that has no other counts with the blank before it.
        return F.when(p == q, 0).when(p.isNull() | q.isNull(), longer + 1).when(longer > PIECE, longer).otherwise(F.levenshtein(p, q))

    def shares() -> Column:
        n = F.greatest(F.length(x), F.length(y)).cast("long")
        count = F.ceil(n / SHARE)
        bound = lambda line, i: F.floor(F.length(line) * i / count).cast("int")
        share = lambda line, i: F.substr(line, bound(line, i) + 1, bound(line, i + 1) - bound(line, i))
        return total(F.transform(F.sequence(F.lit(0).cast("long"), count - 1), lambda i: F.levenshtein(share(x, i), share(y, i))))

    def decided(wx: Column, wy: Column, tx: Column, ty: Column, ox: Column, oy: Column) -> Column:
        cost = total(F.zip_with(pieces(wx, tx, ox), pieces(wy, ty, oy), apart))
        # What is not its own stands once, so array_except keeps all of it, in order.
        in_order = F.array_except(tx, ox) == F.array_except(ty, oy)
        long = F.greatest(F.length(x), F.length(y)) > LONG
        whole = F.call_function("levenshtein", x, y, most) >= 0
        return F.when(in_order & (cost <= most), True).when(long & (_unlike(_letters(x), _letters(y)) > most), False).when(long & (shares() <= most), True).otherwise(whole)

    def compared(wx: Column, wy: Column, tx: Column, ty: Column) -> Column:
        own = lambda t, u, twice: F.concat(F.array_except(t, u), twice)
        each = lambda twice: _let(own(tx, ty, twice), lambda ox: _let(own(ty, tx, twice), lambda oy: decided(wx, wy, tx, ty, ox, oy)))
        return _let(F.concat(_twice(tx), _twice(ty)), each)

    def both(wx: Column, wy: Column) -> Column:
        word_by_word = total(F.zip_with(wx, wy, apart))
        return F.when(word_by_word <= most, True).otherwise(_let(runs(wx), lambda tx: _let(runs(wy), lambda ty: compared(wx, wy, tx, ty))))

    return _let(F.split(x, " "), lambda wx: _let(F.split(y, " "), lambda wy: both(wx, wy)))


def _measured(x: Column, y: Column, percent: int, whole: int) -> Column:
    """As similar(), but lines of up to `whole` characters are compared as a whole at once."""
    most = _most(x, y, percent)
    short = F.greatest(F.length(x), F.length(y)) <= whole
    return F.when(short, F.call_function("levenshtein", x, y, most) >= 0).otherwise(similar(x, y, percent))


def _joined(label: DataFrame, links: DataFrame) -> DataFrame:
    """label after further links, whose ends have a label or are their own."""
    a, b = label.withColumnsRenamed({"id": "a", "label": "la"}), label.withColumnsRenamed({"id": "b", "label": "lb"})
    ends = links.join(a, "a", "left").join(b, "b", "left").select(F.coalesce("la", "a").alias("a"), F.coalesce("lb", "b").alias("b"))
    moved = staged(connected_components(ends), "linelabels").withColumnsRenamed({"id": "old", "label": "new"})
    known = label.unionByName(moved.select(F.col("old").alias("id"), F.col("old").alias("label")).join(label.select("id"), "id", "left_anti"))
    return staged(known.join(moved, F.col("label") == F.col("old"), "left").select("id", F.coalesce("new", "label").alias("label")), "linelabels")


def _mixed(rest: DataFrame, label: DataFrame) -> DataFrame:
    """(key, a, ca, la, tiles, members) of the lists whose members are of several groups."""
    named = rest.join(label.withColumnRenamed("id", "a"), "a", "left").withColumn("la", F.coalesce("label", "a")).drop("label")
    lists = named.groupBy("key").agg(F.min("la").alias("lo"), F.max("la").alias("hi"), F.count("*").alias("members"), F.ceil(F.count("*") / TILE).alias("tiles"))
    return named.join(lists.where("lo <> hi").select("key", "tiles", "members"), "key")


def close_groups(lines: DataFrame, repeated: DataFrame, percent: int) -> DataFrame:
    """(id, label) of connected groups of distinct lines(line_key, chars, line).

    Lines with an equal key make a list.  Each list is first joined with its first member, then, where it is long and
    its members are of several groups, with HUBS others; what is then still of several groups is compared among
    itself, tile by tile and only across groups, since pairs inside one cannot change it.
    """
    alike = f"100 * least(ca, cb) >= {percent} * greatest(ca, cb)"
    # Most pairs with a list's first member are similar, most of the others are not.
    near, measured = (_measured(F.col("x"), F.col("y"), percent, whole) for whole in WHOLE)
    keys = keyed(_one_each(lines, repeated))
    order = Window.partitionBy("key").orderBy("a")
    ranked = keys.withColumns({"rank": F.row_number().over(order), "next": F.lead("a").over(order)})
    shared = staged(ranked.where("rank > 1 OR next IS NOT NULL").select("key", "a", "ca", (F.col("rank") == 1).alias("first")), "linelists")
    lead = shared.where("first").select("key", F.col("a").alias("b"), F.col("ca").alias("cb"))
    rest = shared.where("NOT first").select("key", "a", "ca")
    pairs = rest.join(lead, "key").where(alike)
    pairs = staged(pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "linepairs")
    ends = shared.select(F.col("a").alias("line_key")).distinct()
    text = _marked(lines.select("line_key", "line"), ends).where("marked")
    text = staged(text.groupBy("line_key").agg(F.first("line").alias("line")).join(ends, "line_key", "left_semi"), "linetexts")
    x, y = (text.select(F.col("line_key").alias(i), F.col("line").alias(v)) for i, v in (("a", "x"), ("b", "y")))
    links = staged(pairs.join(x, "a").join(y, "b").select("a", "b", "x", "y").where(near).select("a", "b"), "linelinks")
    tidied(lines.sparkSession)
    label = staged(connected_components(links), "linelabels")
    crowds = _mixed(rest, label).where(f"members > {CROWD}").drop("members")
    hub = crowds.groupBy("key").agg(*[F.min(F.struct(F.xxhash64(F.col("a"), F.lit(turn)), "a", "ca", "la")).alias(f"m{turn}") for turn in range(HUBS)])
    hub = hub.select("key", F.explode(F.array(*[f"m{turn}" for turn in range(HUBS)])).alias("m")).select("key", F.col("m.a").alias("b"), F.col("m.ca").alias("cb"), F.col("m.la").alias("lb"))
    more = crowds.join(hub, "key").where(f"la <> lb AND {alike}").select("a", "b").distinct()
    more = staged(more.join(x, "a").join(y, "b").select("a", "b", "x", "y").where(measured).select("a", "b"), "linelinks")
    if not more.isEmpty():
        label = _joined(label, more)
    mixed = staged(_mixed(rest, label).drop("members"), "linecrowds")
    # A line's keys are few (TIERS), and a pair that meets in several lists is compared in one of them.
    lists = mixed.groupBy("a").agg(F.collect_set("key").alias("ka"))
    mixed = mixed.join(x.join(lists, "a").withColumn("na", _letters(F.col("x"))), "a")
    if not mixed.isEmpty():
        one = mixed.withColumn("tile", F.pmod(F.xxhash64("a"), F.col("tiles")))
        tiles = F.explode(F.sequence(F.lit(0).cast("long"), F.col("tiles") - 1)).alias("t")
        two = mixed.select(F.col("key").alias("k"), F.col("a").alias("b"), F.col("ca").alias("cb"), F.col("la").alias("lb"), F.col("x").alias("y"), F.col("ka").alias("kb"), F.col("na").alias("nb"), tiles)
        across = F.expr(f"key = k AND tile = t AND a < b AND la <> lb AND {alike}") & (_unlike(F.col("na"), F.col("nb")) <= _most(F.col("x"), F.col("y"), percent))
        across = across & F.expr("array_min(array_intersect(ka, kb)) = key") & measured
        # A number of its own, so that few rows with much work each are not put into one task.
        tasks = int(lines.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        one, two = one.repartition(tasks, "key", "tile"), two.repartition(tasks, "k", "t")
        more = staged(one.join(two, across).select("a", "b").distinct(), "linelinks")
        if not more.isEmpty():
            label = _joined(label, more)
    dropped(shared, pairs, text)
    return label


def removed_lines(docs: DataFrame, percent: int = 90, min_chars: int = 20) -> DataFrame:
    """Per document with something to remove: doc, body, places (sorted)."""
    at = staged(line_table(docs), "lines", plain="line")
    repeated = staged(at.groupBy("line_key").count().where("count > 1").select("line_key"), "repeatedlines")
    label = close_groups(at.where(F.col("chars") >= min_chars), repeated, percent)
    # Every line that is equal or close to another, with its group: only their occurrences are read again.
    close = label.select(F.col("id").alias("line_key"), "label")
    equal = repeated.join(close, "line_key", "left_anti").withColumn("label", F.col("line_key"))
    group = staged(close.unionByName(equal), "linegroups")
    rows = _marked(at.select("doc", "body", "place", "line_key"), group.select("line_key")).where("marked").drop("marked")
    rows = staged(rows.join(group, "line_key").drop("line_key"), "groupedlines")
    keep = rows.groupBy("label").agg(F.min(F.struct("doc", "body", "place")).alias("keep"))
    gone = rows.join(keep, "label").where("NOT (keep.doc <=> doc AND keep.body = body AND keep.place = place)")
    gone = staged(gone.groupBy("doc", "body").agg(F.sort_array(F.collect_set("place")).alias("places")), "gone")
    dropped(at, repeated, label, group, rows)
    tidied(docs.sparkSession)
    return gone


def dedup_lines(docs: DataFrame, percent: int = 90, min_chars: int = 20) -> DataFrame:
    """All columns of docs with the text less its repeated lines, and n_lines, n_removed."""
    gone = removed_lines(docs, percent, min_chars).withColumnsRenamed({"doc": "gone_doc", "body": "gone_body"})
    # One struct holds all input columns, so no name of theirs can meet one of ours.
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col("doc_id").cast("long").alias("doc"), F.xxhash64("text").alias("body"))
    # Only documents that may lose a line are exchanged.
    rows = _marked(rows.withColumn("line_key", F.col("body")), gone.select(F.col("gone_body").alias("line_key")))
    out = rows.where("marked").join(gone, F.expr("doc <=> gone_doc AND body = gone_body"), "left").select("row", "places")
    out = out.unionByName(rows.where("NOT marked").select("row", F.lit(None).cast("array<int>").alias("places")))
    lines = F.split(F.col("row.text"), "\n")
    left = F.array_join(F.filter(lines, lambda x, i: ~F.array_contains("places", i)), "\n")
    kept = F.when(F.col("places").isNull(), F.col("row.text")).otherwise(left)
    columns = [(kept if c == "text" else F.col(f"row.`{c}`")).alias(c) for c in docs.columns if c not in ("n_lines", "n_removed")]
    n_lines = F.when(F.col("row.text").isNull(), 0).otherwise(F.size(lines)).alias("n_lines")
    n_removed = F.when(F.col("places").isNull(), 0).otherwise(F.size("places")).alias("n_removed")
    return out.select(*columns, n_lines, n_removed)
