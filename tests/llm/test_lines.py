"""Line dedup against brute force."""

import random
import re

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from shapematch.llm import lines

RNG = random.Random(21)
VOCAB = ["".join(RNG.choice("abcdefghijklmnop") for _ in range(RNG.randrange(3, 9))) for _ in range(400)]


def phrase(n):
    return " ".join(RNG.choice(VOCAB) for _ in range(n))


def removed(df):
    return {r.doc_id: list(r._removed or []) for r in lines._with_removed(df, df).collect()}


def brute(texts, k=lines.SHINGLE):
    """Numbers of the lines that go, by comparing every line with every other."""
    each = [(i, no, " ".join(re.findall(lines.WORD, x))) for i, t in enumerate(texts) for no, x in enumerate((t or "").split("\n"))]
    each = [(i, no, {x[j : j + k] for j in range(max(1, len(x) - k + 1))}) for i, no, x in each if x]
    root = list(range(len(each)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for x in range(len(each)):
        for y in range(x):
            a, b = each[x][2], each[y][2]
            if 100 * len(a & b) >= 80 * len(a | b):
                p, q = find(x), find(y)
                root[max(p, q)] = min(p, q)
    out = {i: [] for i in range(len(texts))}
    for x, (i, no, _) in enumerate(each):
        if find(x) != x:
            out[i].append(no)
    return out


def edited(line):
    words = line.split()
    words[RNG.randrange(len(words))] = RNG.choice(VOCAB)
    return " ".join(words)


def test_long_tokens_are_read_to_their_end(docs_of):
    texts = ["https://example.org/a", "https://example.org/zzz", "0123456789abcdef" * 2 + "q" * 60, "0123456789abcdef" * 2 + "é" * 60, "https://example.org/zzz "]
    assert removed(docs_of(texts)) == {0: [], 1: [], 2: [], 3: [], 4: [0]} == brute(texts)


def test_brute_force(docs_of):
    """Single edited words, long tokens, short lines, white space, other letters, and a group around one line."""
    texts = [None, "", " \n\t", "a\n a\t\nab", "abcdef\nabcdefg\nabcdefgh", "tail\ntail \nTail", "é̈ü ñ　b\x85c", "é̈ü  ñ　b\x85c", "👍" * 9 + "x" * 20, "👍" * 9 + "x" * 19 + "z"]
    for n in (4, 8, 10, 12, 14, 16, 20, 30, 60):
        for _ in range(6):
            line = phrase(n)
            texts.append("\n".join([line, phrase(3), edited(line)]))
    for n in (30, 45, 80, 200):
        token = "".join(RNG.choice("abcdef0123456789") for _ in range(n))
        texts += [token, token[:-1] + "!", token[:12] + token[::-1], token[1:]]
    base = phrase(25)
    for _ in range(50):
        line = base
        for _ in range(RNG.choice([0, 1, 1, 2, 3, 5])):
            line = edited(line)
        texts.append(line)
    want = brute(texts)
    assert sum(map(len, want.values())) > 60 and removed(docs_of(texts)) == want


@pytest.mark.parametrize("group", [2, 40])
def test_repeated_phrases_count_once(docs_of, group):
    """A phrase three times and four times: nearly the same set, whatever the size of the group."""
    part = phrase(15)
    texts = [" ".join([part] * (k + 3)) for k in range(group)]
    got = removed(docs_of([*texts, phrase(30)]))
    assert got == {0: []} | {i: [0] for i in range(1, group)} | {group: []}


@pytest.mark.parametrize("size", [9, 18, 36])
def test_recall_at_the_threshold(spark, size):
    """Pairs of sets of a similarity of exactly 0.8: at least 0.99 of them meet."""
    pairs = 3000
    each = np.random.default_rng(size).integers(-(1 << 63), 1 << 63, (pairs, size // 9 * 10))
    keys = []
    for part in (each[:, size // 9 :], each[:, : size // 9 * 9]):
        rows = pd.DataFrame({"one": np.repeat(np.arange(pairs), size), "two": 0, "h0": part.ravel()})
        got = lines.with_bands(spark.createDataFrame(rows)).orderBy("one").toPandas()
        keys.append(np.array(got["bands"].tolist()).reshape(pairs, lines.BANDS))
    assert (keys[0] == keys[1]).any(axis=1).mean() >= 0.99


def test_recall_on_documents(spark):
    """Of the similar pairs of distinct lines of the smallest table, found by brute force, at least 0.99 end in one component."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    rows = lines.split_lines(docs).select("line").distinct().toPandas()["line"].tolist()
    k = lines.SHINGLE
    sets = [{x[j : j + k] for j in range(max(1, len(x) - k + 1))} for x in rows]
    where = {}
    for i, s in enumerate(sets):
        for g in s:
            where.setdefault(g, []).append(i)
    similar = []
    for i, s in enumerate(sets):
        common = {}
        for g in s:
            for j in where[g]:
                if j < i:
                    common[j] = common.get(j, 0) + 1
        similar += [(i, j) for j, c in common.items() if 100 * c >= 80 * (len(s) + len(sets[j]) - c)]
    one = spark.createDataFrame([(i, x) for i, x in enumerate(rows)], "doc_id bigint, text string")
    kept = set(range(len(rows))) - {r.doc_id for r in lines.removed_lines(one).collect()}
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in similar:
        p, q = find(a), find(b)
        root[max(p, q)] = min(p, q)
    want = {find(i) for i in range(len(rows))}
    assert len(similar) > 20 and want <= kept and len(kept - want) <= 0.01 * len(similar)


def test_columns_of_any_name_stay(spark):
    one, two = phrase(20), phrase(20)
    rows = [(1, f"{one}\n{two}", "mine", 7), (2, f"{two}\n{one}\n{phrase(9)}", None, None), (None, None, "x", 1), (None, "", "y", 2), (None, f"{phrase(5)}\n{one}", "z", 3)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, _text string, _removed int").selectExpr("*", "_text AS _row", "1 AS `a.b`")
    out = lines.dedup_documents(df)
    got = {r._text: (r.doc_id, r.text, r._removed) for r in out.collect()}
    assert out.columns == df.columns
    assert got == {"mine": rows[0][:2] + (7,), None: (2, rows[1][1].split("\n")[2], None), "x": (None, None, 1), "y": (None, "", 2), "z": (None, rows[4][1].split("\n")[0], 3)}


def test_rows_that_share_an_id(spark):
    """The same id with other texts is another document; the same id and text is the same one."""
    a, b, c = phrase(20), phrase(20), phrase(20)
    df = spark.createDataFrame([(1, f"{a}\n{b}"), (1, f"{c}\n{a}"), (1, f"{a}\n{b}"), (2, c)], "doc_id bigint, text string")
    got = sorted((r.doc_id, r.text, r._removed) for r in lines._with_removed(df, df).collect() if r._removed)
    kept = sorted((r.doc_id, r.text) for r in lines.dedup_documents(df).collect())
    assert got[-1] == (2, c, [0]) and len(got) == 2 + (got[0][1] == got[1][1])
    assert {x for _, t in kept for x in t.split("\n")} == {a, b, c}


def test_very_long_line(docs_of):
    """Half a million characters, once as they are and once with one word put in."""
    words = [RNG.choice(VOCAB) + str(i) for i in range(60_000)]
    longer = words[:30_000] + ["inserted"] + words[30_000:]
    assert removed(docs_of([" ".join(words), " ".join(longer), phrase(12)])) == {0: [], 1: [0], 2: []}


def test_hot_bucket(docs_of):
    """Hundreds of lines that share most words with one of them, and one line in a third of all rows."""
    base = phrase(40)
    texts = [edited(base) for _ in range(300)] + [base] * 150
    got = removed(docs_of(texts))
    assert sum(not x for x in got.values()) == 1 and not got[0]


def test_no_pair_of_a_bucket_is_left_out(docs_of, monkeypatch):
    """One bucket for all lines: many groups that differ, and a chain from one group to the next."""
    monkeypatch.setattr(lines, "with_bands", lambda hashed: hashed.select("one", "two", F.array(F.lit(1).cast("bigint")).alias("bands")).distinct())
    head, texts = phrase(6), []
    for _ in range(12):
        line = head + " " + phrase(20)
        texts += [line, edited(line), line + " " + phrase(2)]
    words = phrase(60).split()
    texts += [" ".join(words[i : i + 40]) for i in range(0, 20, 2)]
    want = brute(texts)
    assert sum(map(len, want.values())) > 30 and removed(docs_of(texts)) == want


def test_pairs_of_a_large_bucket(docs_of, monkeypatch):
    """One bucket, larger than what is paired: no similar pair is lost, and lines that share half of their shingles are not compared."""
    monkeypatch.setattr(lines, "with_bands", lambda hashed: hashed.select("one", "two", F.array(F.lit(1).cast("bigint")).alias("bands")).distinct())
    monkeypatch.setattr(lines, "SPELLED", 4)
    compared, compare = [], lines.compare

    def counted(pairs, texts):
        compared.append(pairs.count())
        return compare(pairs, texts)

    monkeypatch.setattr(lines, "compare", counted)
    head = phrase(20)
    texts = [f"{head} {phrase(20)}" for _ in range(40)]
    assert removed(docs_of(texts)) == brute(texts) and sum(compared) < 20
    line = phrase(60)
    for _ in range(20):
        line = edited(line)
        texts.append(line)
    texts += [edited(t) for t in texts[:5]]
    want = brute(texts)
    assert sum(map(len, want.values())) > 5 and removed(docs_of(texts)) == want
