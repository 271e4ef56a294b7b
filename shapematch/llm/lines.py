"""Fuzzy line dedup by MinHash, in DataFrame expressions.

A line is the set of its character shingles: the ``SHINGLE`` characters from
every character on, white space taken as one blank and none at the ends; a
shorter line is one shingle.  Shingles are cut out of the line in a code of four
bytes a character, where places are known without counting characters.  Equal
lines are one class.  A class has
``GRID * ROWS`` minima, each over a permutation of its own of all shingles; they
stand in a grid, and a band key is made of ``ROWS`` of them: a row of the grid,
or a slanted row.  Lines of a similarity of 0.8 share one of the ``2 * GRID``
keys with a chance of 0.995.

The members of a bucket are compared with its centre, the one with most company
over all its buckets; after that, one of those that were similar to no centre yet
is the next centre, ``ROUNDS`` times in all.  Large groups of near copies are
connected then.  Lines of a bucket that no links connect yet, its centres aside,
are paired if the bucket has up to ``SPELLED`` of them; in larger ones they
meet under their rarest shingles, as many as similar sets need (a prefix filter).
So no similar pair that shares a bucket stays apart.  A line that meets others has
``BITS`` words of 64 bits, and every shingle sets one bit; bits that differ come of
different shingles that only one of both has, so that more of them than similar
sets of these sizes leave room for rule a pair out.  What is left is compared exactly:
the shingle sets of both lines are intersected.
Components are found by joins, and of each the line that comes first (smallest
doc_id, then text, then place) stays.  What the keys miss is measured in the tests.

Hot lines and hot buckets: equal lines meet in partial aggregates before any
shuffle; a bucket is a centre and slim rows; a centre that many are compared
with, and a shingle that many are left under, are dealt to several tasks.

Cases: null and empty texts and lines without a word are left as they are;
repeated rows lose their lines, as the first copy has them, but rows that are
equal in doc_id and text are one document and keep the same lines; a null
doc_id comes last; an empty table gives an empty result; other columns stay
with ``dedup_documents``, whatever their names.
"""

from __future__ import annotations

import operator
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import SPACE_CLASS, WORD, fixed_numbers, settle, small, stored, table, wide_id
from .components import components

SHINGLE = 7  # characters
PERCENT = 80
# A key is made of ROWS minima; the grid has GRID rows, straight and slanted, and a minimum is used twice.
ROWS, GRID = 4, 7
BANDS = 2 * GRID
ROUNDS = 3
STEP = 16  # start positions that share a row, a power of two
PER_SALT = 256
SPELLED = 256  # lines of a bucket that are paired
PART = 16
BITS = 16  # words of 64 bits
_WIDTH = 4  # bytes of a character's code


def _neat(line: Column) -> Column:
    """White space as one blank, none at the ends."""
    spaced = F.startswith(line, F.lit(" ")) | F.endswith(line, F.lit(" "))
    for other in ("  ", "\t", "\x0b", "\x0c", "\r"):  # cheaper than an expression; there are no line feeds in a line
        spaced = spaced | F.contains(line, F.lit(other))
    return F.when(spaced, F.trim(F.regexp_replace(line, f"{SPACE_CLASS}+", " "))).otherwise(line)


def _mark() -> Column:
    return F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit("")))


def split_lines(docs: DataFrame) -> DataFrame:
    """(doc_id, mark, no, line, one, two) of every line with a word; ``no`` counts all lines from 0."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), _mark().alias("mark"), F.posexplode(F.split(text, "\n")).alias("no", "line"))
    rows = rows.filter(F.rlike("line", F.lit(WORD))).withColumn("line", _neat(F.col("line")))
    return rows.withColumns({"one": F.xxhash64("line"), "two": F.xxhash64(F.lit(1), "line")})


def _codes(line: str) -> Column:
    return F.encode(line, "UTF-32")


def _end(codes: str) -> Column:
    """Where the last shingle starts, from 1."""
    return F.greatest(F.octet_length(codes) - (_WIDTH * SHINGLE - 1), F.lit(1))


def _hash_at(codes: str, place: Column) -> Column:
    return F.xxhash64(F.substring(codes, place, F.lit(_WIDTH * SHINGLE)))


def shingles(lines: DataFrame) -> DataFrame:
    """(one, two, h0, h1, ...): hashes of the shingles at ``STEP`` positions in turn, of all positions of all lines."""
    rows = lines.select("one", "two", _codes("line").alias("codes")).withColumn("end", _end("codes"))
    rows = rows.select("one", "two", "codes", "end", F.explode(F.sequence(F.lit(0), F.col("end") - 1, F.lit(_WIDTH * STEP))).alias("i"))
    # Steps are powers of two, so that a place is put together without adding; near the end of a line the last shingle stands in for those that do not exist.
    places = [F.least(F.col("i").bitwiseOR(F.lit(_WIDTH * j + 1)), F.col("end")) for j in range(STEP)]
    return rows.select("one", "two", *[_hash_at("codes", x).alias(f"h{j}") for j, x in enumerate(places)])


def _keys() -> list[Column]:
    at = [[(c, (row + c * slant) % GRID) for c in range(ROWS)] for slant in (0, 1) for row in range(GRID)]
    return [F.xxhash64(F.lit(i), *[F.col(f"m{c * GRID + row}") for c, row in cells]) for i, cells in enumerate(at)]


def with_bands(hashed: DataFrame) -> DataFrame:
    """(one, two, bands) of rows (one, two, h0, ...): the band keys of every class.

    A permutation of hashes is a rotation by a number of bits of its own and an
    exclusive-or, so that each orders them by other bits first.
    """
    names = [c for c in hashed.columns if c[0] == "h"]
    seeds = fixed_numbers("line minima", ROWS * GRID, 63)

    def least(j):
        r = j * (64 // (ROWS * GRID))

        def moved(c):
            turned = F.shiftleft(c, r).bitwiseOR(F.shiftrightunsigned(c, 64 - r)) if r else F.col(c)
            return turned.bitwiseXOR(F.lit(seeds[j]))

        return F.min(F.least(*map(moved, names)) if len(names) > 1 else moved(names[0])).alias(f"m{j}")

    return hashed.groupBy("one", "two").agg(*[least(j) for j in range(ROWS * GRID)]).select("one", "two", F.array(*_keys()).alias("bands"))


def _set(line: str) -> Column:
    """The distinct shingles of a line."""
    cut = F.regexp_extract_all(line, F.lit(f"(?s)(?=(.{{{SHINGLE}}}))."), F.lit(1))
    return F.when(F.length(line) < SHINGLE, F.array(line)).otherwise(F.array_distinct(cut))


def signatures(texts: DataFrame) -> DataFrame:
    """(one, n, bits): as many shingles as a class can have, and ``BITS`` words in which each sets a bit."""
    sizes = texts.select("one", F.greatest(F.length("line") - SHINGLE + 1, F.lit(1)).alias("n"))
    hashed = shingles(texts)
    names = [c for c in hashed.columns if c[0] == "h"]
    rows = hashed.select(
        "one",
        *[F.expr(f"cast({c} & {BITS - 1} AS int)").alias(f"w{c}") for c in names],
        *[F.expr(f"shiftleft(1L, cast(shiftrightunsigned({c}, 32) & 63 AS int))").alias(f"b{c}") for c in names],
    )
    words = [F.expr("bit_or(" + " | ".join(f"if(w{c} = {k}, b{c}, 0L)" for c in names) + ")") for k in range(BITS)]
    return stored(sizes.join(rows.groupBy("one").agg(F.array(*words).alias("bits")), "one"))


def _could() -> Column:
    """Whether sets of (n, bits) and (o_n, o_bits) can be similar."""
    apart = reduce(operator.add, [F.bit_count(F.get("bits", F.lit(k)).bitwiseXOR(F.get("o_bits", F.lit(k)))) for k in range(BITS)])
    return apart * (100 + PERCENT) <= (100 - PERCENT) * (F.col("n") + F.col("o_n"))


def _other(*names: str) -> list[Column]:
    return [F.col(c).alias(f"o_{c}") for c in names]


def _hopeful(pairs: DataFrame, signs: DataFrame) -> DataFrame:
    """The pairs (end, one) that can be similar."""
    ends = signs.select(F.col("one").alias("end"), F.col("n").alias("o_n"), F.col("bits").alias("o_bits"))
    return pairs.join(signs, "one").join(ends, "end").filter(_could()).select("end", "one")


def compare(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """(end, one, a, b, linked) of the pairs (end, one): the full ids, and whether they are similar."""
    wide = wide_id("one", "two")
    many = pairs.groupBy("end").agg(F.floor((F.count(F.lit(1)) + PER_SALT - 1) / PER_SALT).cast("int").alias("salts"))
    heads = texts.select(F.col("one").alias("end"), wide.alias("a"), F.col("line").alias("held")).join(many, "end")
    heads = heads.select("end", "a", "held", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"))
    dealt = pairs.join(many, "end").select("end", "one", F.pmod(F.xxhash64("one"), F.col("salts")).cast("int").alias("salt"))
    rows = dealt.join(texts.select("one", wide.alias("b"), "line"), "one").join(heads, ["end", "salt"])
    sets = F.array(F.struct(_set("held").alias("x"), _set("line").alias("y")))

    def linked(s):
        return F.size(F.array_intersect(s["x"], s["y"])) * (100 + PERCENT) >= PERCENT * (F.size(s["x"]) + F.size(s["y"]))

    # A variable of a lambda, so that the sets are made once and not wherever they are used.
    return rows.select("end", "one", "a", "b", F.exists(sets, linked).alias("linked"))


def _rarest(crowd: DataFrame, texts: DataFrame) -> DataFrame:
    """(h, one, component, n, bits, size, nth, salts): the lines (one, component, n, bits) under their rarest shingles.

    Shingles are ordered from rare to frequent among these lines.
    """
    hashed = F.array_distinct(F.transform(_set("line"), lambda g: F.xxhash64(g)))
    sets = texts.select("one", "line").join(small(crowd), "one").select("one", "component", hashed.alias("set"))
    rows = sets.select("one", "component", F.size("set").alias("size"), F.explode("set").alias("h"))
    often = rows.groupBy("h").agg(F.count(F.lit(1)).alias("often"), F.min("component").alias("low"), F.max("component").alias("high"))
    slim = rows.drop("component").join(often, "h").withColumn("nth", F.row_number().over(W.partitionBy("one").orderBy("often", "h")))
    first = slim.filter((F.col("nth") <= F.col("size") - F.ceil(PERCENT * F.col("size") / 100.0) + 1) & (F.col("low") != F.col("high")))
    first = first.select("h", "one", "size", "nth", F.ceil(F.col("often") / PER_SALT).cast("int").alias("salts"))
    return stored(first.join(small(crowd), "one"))


def _meeting(entries: DataFrame, some: Column) -> DataFrame:
    """(o_one, one): pairs of the lines under ``entries`` with ``some`` of them that can be similar, of different components.

    Sets of n and m that share s share one of the first n - s + 1 of the one and m - s + 1 of the other.
    """
    dealt = entries.withColumn("salt", F.pmod(F.xxhash64("one"), F.col("salts")).cast("int"))
    other = entries.filter(some).select("h", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"), *_other("one", "component", "n", "bits", "size", "nth"))
    shared = F.ceil(PERCENT * (F.col("size") + F.col("o_size")) / float(100 + PERCENT))
    near = F.least("size", "o_size") * 100 >= PERCENT * F.greatest("size", "o_size")
    early = near & (F.col("nth") <= F.col("size") - shared + 1) & (F.col("o_nth") <= F.col("o_size") - shared + 1)
    met = dealt.join(other, ["h", "salt"]).filter("component <> o_component").filter(early & _could())
    return met.select(F.greatest("one", "o_one").alias("o_one"), F.least("one", "o_one").alias("one"))


def _label(verdicts: DataFrame) -> DataFrame:
    """(one, component) of what links connect."""
    found = components(verdicts.filter("linked").select("end", "one"), "end", "one")
    return small(settle(found)).select(F.col("node").alias("one"), "component")


def _left_over(met: DataFrame, verdicts: DataFrame, centres: DataFrame, texts: DataFrame, signs: DataFrame) -> DataFrame:
    """Verdicts of the pairs that no links connect yet and that can be similar, of lines that share a bucket and were not its centre.

    ``met`` has key and one, ``centres`` key and end.  In large buckets all lines
    first meet one in ``PART``: what that connects, as it does where many are
    similar, need not be paired after it.
    """
    labels = _label(verdicts)
    rest = met.join(centres.select("key", F.col("end").alias("one")), ["key", "one"], "left_anti")
    rest = settle(rest.join(labels, "one", "left").select("key", "one", F.coalesce("component", "one").alias("component")))
    apart = rest.groupBy("key").agg(F.min("component").alias("low"), F.max("component").alias("high"), F.count(F.lit(1)).alias("many")).filter("low <> high")
    rest = rest.join(apart.select("key", "many"), "key").join(signs, "one")
    rest = stored(rest.select("key", "one", "component", "n", "bits", "many"))
    few = rest.filter(F.col("many") <= SPELLED).drop("many")
    other = few.select("key", *_other("one", "component", "n", "bits"))
    pairs = few.join(other, "key").filter("one < o_one and component <> o_component").filter(_could()).select("o_one", "one")
    crowd = settle(rest.filter(F.col("many") > SPELLED).select("one", "component", "n", "bits").dropDuplicates(["one"]))
    entries = None if crowd.isEmpty() else _rarest(crowd, texts)
    if entries is not None:
        pairs = pairs.unionByName(_meeting(entries, F.pmod(F.xxhash64("one", F.lit(1)), F.lit(PART)) == 0))
    found = _judged(pairs, verdicts, texts)
    if entries is None:
        return found
    verdicts = verdicts.unionByName(found)
    relabelled = entries.drop("component").join(_label(verdicts), "one", "left").withColumn("component", F.coalesce("component", "one"))
    return found.unionByName(_judged(_meeting(relabelled, F.lit(True)), verdicts, texts))


def _judged(pairs: DataFrame, verdicts: DataFrame, texts: DataFrame) -> DataFrame:
    """Verdicts of the pairs (o_one, one) that have none."""
    pairs = settle(_unlike(pairs.distinct().select(F.col("o_one").alias("end"), "one"), verdicts))
    return settle(compare(pairs, texts))


def _unlike(pairs: DataFrame, verdicts: DataFrame) -> DataFrame:
    """The pairs without a verdict in either order."""
    both = verdicts.select("end", "one").unionByName(verdicts.select(F.col("one").alias("end"), F.col("end").alias("one")))
    return pairs.join(both, ["end", "one"], "left_anti")


def line_links(docs: DataFrame) -> DataFrame | None:
    """(a, b): similar classes, enough to connect all similar ones that share a bucket; None if nothing meets."""
    lines = split_lines(docs.select("doc_id", "text"))
    each = stored(with_bands(shingles(lines)).select("one", "bands"))
    entries = each.select(F.explode("bands").alias("key"), "one")
    groups = settle(entries.groupBy("key").agg(F.count(F.lit(1)).alias("many")).filter("many > 1"))
    first = stored(entries.join(small(groups), "key").select("key", "one", "many"))
    company = settle(first.groupBy("one").agg(F.sum("many").alias("company")))
    texts = lines.select("one", "two", "line").join(small(company.select("one")), "one", "left_semi")
    texts = stored(texts.groupBy("one", "two").agg(F.first("line").alias("line")))
    signs = small(signatures(texts))
    met = first.join(company, "one").select("key", "one", "company", F.lit(True).alias("alone"))
    verdicts, centres = None, None
    for _ in range(ROUNDS):
        centre = met.filter("alone").groupBy("key").agg(F.max(F.struct("company", "one"))["one"].alias("end"))
        met = settle(met.join(centre, "key").select("key", "one", "company", "alone", "end"))
        if met.isEmpty():
            break
        pairs = met.filter("one <> end").select("end", "one").distinct()
        pairs = settle(_hopeful(pairs if verdicts is None else _unlike(pairs, verdicts), signs))
        chosen = met.filter("one = end").select("key", "end")
        centres = chosen if centres is None else centres.unionByName(chosen)
        found = settle(compare(pairs, texts))
        verdicts = found if verdicts is None else verdicts.unionByName(found)
        linked = verdicts.filter("linked").select("end", "one")
        hits = linked.unionByName(linked.select(F.col("one").alias("end"), F.col("end").alias("one"))).withColumn("hit", F.lit(True)).distinct()
        alone = F.col("alone") & (F.col("one") != F.col("end")) & F.col("hit").isNull()
        met = met.join(hits, ["end", "one"], "left").select("key", "one", "company", alone.alias("alone"))
    if verdicts is None:
        return None
    # In buckets of up to three every pair has met a centre, or both are linked with one.
    rest = _left_over(first.filter("many > 3").select("key", "one"), verdicts, centres, texts, signs)
    return verdicts.unionByName(rest).filter("linked").select("a", "b")


def removed_lines(docs: DataFrame) -> DataFrame:
    """(doc_id, mark, removed): numbers of the lines that go, for documents that lose any."""
    slim = stored(split_lines(docs.select("doc_id", "text")).select("doc_id", "mark", "no", wide_id("one", "two").alias("own")))
    place = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "mark", "no")
    each = slim.groupBy("own").agg(F.min(place).alias("place"))
    links = line_links(docs)
    if links is not None:
        found = settle(components(links, "a", "b"))
        named = each.join(small(found.select(F.col("node").alias("own"), "component")), "own", "left")
        each = named.groupBy(F.coalesce("component", "own").alias("own")).agg(F.min("place").alias("place"))
    first = each.select("place.doc_id", "place.mark", "place.no", F.lit(True).alias("stays"))
    rows = slim.select("doc_id", "mark", "no", F.lit(False).alias("stays")).unionByName(first)
    sets = [F.collect_set(F.when(x, F.col("no"))).alias(name) for name, x in (("every", ~F.col("stays")), ("kept", F.col("stays")))]
    per = rows.groupBy("doc_id", "mark").agg(*sets).select("doc_id", "mark", F.array_sort(F.array_except("every", "kept")).alias("removed"))
    return per.filter(F.size("removed") > 0)


def _with_removed(rows: DataFrame, docs: DataFrame) -> DataFrame:
    """``rows`` (with doc_id and text) and ``_removed``, null where nothing goes."""
    gone = small(settle(removed_lines(docs))).select(F.col("doc_id").alias("_gone_id"), F.col("mark").alias("_gone_mark"), F.col("removed").alias("_removed"))
    held = rows.select(F.struct("*").alias("_row"))
    mark = F.xxhash64(F.coalesce(F.col("_row.text").cast("string"), F.lit("")))
    out = held.join(gone, F.col("_row.doc_id").cast("bigint").eqNullSafe(F.col("_gone_id")) & (mark == F.col("_gone_mark")), "left")
    return out.select(*[F.col(f"_row.`{c}`") for c in rows.columns], "_removed")


def _numbers(text: Column) -> Column:
    """Numbers of the lines with a word."""
    return F.array_compact(F.transform(F.split(F.coalesce(text, F.lit("")), "\n"), lambda x, i: F.when(F.rlike(x, F.lit(WORD)), i)))


def dedup_documents(docs: DataFrame) -> DataFrame:
    """The documents with the lines that stay; those that lose every line with a word go."""
    slim = docs.select("doc_id", "text")
    gone = small(settle(removed_lines(slim))).select(F.struct("*").alias("_gone"))
    held = docs.select(F.struct("*").alias("_row"))
    text = F.col("_row.text").cast("string")
    mark = F.xxhash64(F.coalesce(text, F.lit("")))
    rows = held.join(gone, F.col("_row.doc_id").cast("bigint").eqNullSafe(F.col("_gone.doc_id")) & (mark == F.col("_gone.mark")), "left")
    parts = F.split(text, "\n")
    stay = F.array_except(F.sequence(F.lit(0), F.size(parts) - 1), F.col("_gone.removed"))
    left = F.when(F.col("_gone").isNull(), text).otherwise(F.array_join(F.transform(stay, lambda i: F.get(parts, i)), "\n"))
    rows = rows.select("_row", F.col("_gone").isNotNull().alias("_cut"), left.alias("_left")).filter(~F.col("_cut") | F.rlike("_left", F.lit(WORD)))
    new = {"text": F.col("_left"), "n_chars": F.length("_left").cast("bigint")}
    return rows.select(*[new[c].alias(c) if c in new else F.col(f"_row.`{c}`") for c in docs.columns])


def op9_fuzzy_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_lines (with a word), n_removed, removed (their numbers)."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    counted = _with_removed(docs, docs).select("doc_id", F.size(_numbers(F.col("text"))).cast("bigint").alias("n_lines"), "_removed")
    removed = F.coalesce("_removed", F.array().cast("array<int>"))
    return counted.select("doc_id", "n_lines", F.size(removed).cast("bigint").alias("n_removed"), removed.alias("removed"))


QUERIES = {"op9_fuzzy_line_dedup": op9_fuzzy_line_dedup}
