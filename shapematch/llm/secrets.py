"""Secret scans behind a trigram index.

Each rule is a regular expression.  From its syntax tree follows a Boolean
query over trigrams that every text with a match must satisfy.  The index
holds, for each trigram that some query asks for, the texts that contain it;
the postings of a query are intersected by counting, and only the texts that
remain are searched with the expression.  A rule whose query is empty is
searched for in every text.  Plans are made on the driver from the rules
alone; everything on the data is DataFrame expressions.

Cases: null and empty texts have no spans; spans are in code points, end
exclusive; matches of one rule do not overlap, those of several may; repeated
rows repeat; an empty table gives an empty result; ``scan`` keeps other columns,
whatever their names, as it puts the row into one column.
"""

from __future__ import annotations

from dataclasses import dataclass
from re import _parser as syntax

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import settle, small, table


@dataclass(frozen=True)
class Rule:
    """``least`` is the smallest number of characters of the group ``judged`` (0: the match)."""

    kind: str
    pattern: str
    judged: int = 0
    least: int = 1


# The rules.  The first three are the base; the order is that of the kinds.
RULES = (
    Rule("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 20),
    Rule("hex", r"[0-9a-f]{24,}", 0, 24),
    Rule("private_key", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("github", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("google", r"AIza[A-Za-z0-9_-]{35}"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,999}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
    Rule("bearer", r"(?i:bearer)\x20+([A-Za-z0-9+/_.=-]{16,})", 1, 16),
)
BASE = ("assign", "access", "hex")
MOST_STRINGS = 64
RUN = 256  # matches of a text that are placed together


class Need:
    """What a piece of a pattern can match.

    ``exact`` is the set of all (folded) strings it can match, if few and
    known.  ``query`` is a set of clauses, each a set of alternatives, each a
    frozenset of trigrams: every clause needs one alternative all of whose
    trigrams occur.
    """

    def __init__(self, exact=None, query=frozenset()):
        self.exact, self.query = exact, query

    def clauses(self):
        """The query, with what the exact strings say."""
        if self.exact is None:
            return self.query
        options = frozenset(frozenset(s[i : i + 3] for i in range(len(s) - 2)) for s in self.exact)
        return self.query | ({options} if all(options) and options else frozenset())


def _items(tree) -> Need:
    """A sequence: exact parts are joined as long as they stay few."""
    run: set[str] | None = {""}
    query: frozenset = frozenset()
    for op, arg in tree:
        part = _item(op, arg)
        joined = None
        if run is not None and part.exact is not None and len(run) * len(part.exact) <= MOST_STRINGS:
            joined = {a + b for a in run for b in part.exact}
        if joined is None:
            query |= Need(run).clauses() | part.query
            run = part.exact
        else:
            run, query = joined, query | part.query
    if len(query) == 0 and run is not None:
        return Need(run)
    return Need(None, query | (Need(run).clauses() if run is not None else frozenset()))


def _item(op, arg) -> Need:
    name = str(op)
    if name == "LITERAL":
        return Need({chr(arg).lower()})
    if name == "IN":
        chars: set[str] = set()
        for kind, x in arg:
            if str(kind) == "LITERAL":
                chars.add(chr(x).lower())
            elif str(kind) == "RANGE" and x[1] - x[0] < 8:
                chars |= {chr(c).lower() for c in range(x[0], x[1] + 1)}
            else:
                return Need()
        return Need(chars) if len(chars) <= 8 else Need()
    if name == "SUBPATTERN":
        return _items(arg[3])
    if name == "BRANCH":
        parts = [_items(x) for x in arg[1]]
        if all(p.exact is not None for p in parts) and sum(len(p.exact) for p in parts) <= MOST_STRINGS:
            return Need(set().union(*(p.exact for p in parts)))
        alternatives = frozenset()
        for p in parts:
            c = [x for x in p.clauses() if len(x) == 1]
            if not c:
                return Need()
            alternatives |= {frozenset().union(*(next(iter(x)) for x in c))}
        return Need(None, frozenset({alternatives}))
    if name in ("MAX_REPEAT", "MIN_REPEAT"):
        low, high, tree = arg
        part = _items(tree)
        if (low, high) == (0, 1) and part.exact is not None:
            return Need(part.exact | {""})
        if low == 0:
            return Need()
        if low == high == 1:
            return part
        return Need(None, part.clauses())
    return Need()


def trigram_query(pattern: str) -> frozenset:
    """Clauses over folded trigrams that hold for every text with a match; empty: no help.

    An alternative that asks for more than another one of its clause is left out.
    """
    return frozenset(
        frozenset(a for a in clause if not any(b < a for b in clause)) for clause in _items(syntax.parse(pattern)).clauses()
    )


def plan(rules=RULES) -> list[tuple[str, int, int, int, int, str]]:
    """(kind, clauses of the rule, clause, alternative, its trigrams, trigram) for all rules."""
    rows = []
    for rule in rules:
        clauses = sorted(trigram_query(rule.pattern), key=lambda c: sorted(map(sorted, c)))
        for i, clause in enumerate(clauses):
            for j, alternative in enumerate(sorted(clause, key=sorted)):
                rows += [(rule.kind, len(clauses), i, j, len(alternative), t) for t in sorted(alternative)]
    return rows


def postings(docs: DataFrame, trigrams: list[str]) -> DataFrame:
    """(trigram, doc_id): the texts that contain each of the trigrams, in any case."""
    folded = docs.select("doc_id", F.lower(F.col("text").cast("string")).alias("folded"))
    held = [F.when(F.contains(F.col("folded"), F.lit(t)), F.lit(t)) for t in trigrams]
    return folded.select("doc_id", F.explode(F.array_compact(F.array(*held))).alias("trigram"))


def candidates(index: DataFrame, rules=RULES) -> DataFrame:
    """(doc_id, kinds): the rules whose query the postings of a text satisfy."""
    rows = plan(rules)
    asked = index.sparkSession.createDataFrame(rows, "kind string, clauses int, clause int, alternative int, need int, trigram string")
    met = (
        index.join(F.broadcast(asked), "trigram")  # as many rows as the rules have trigrams, whatever the corpus
        .groupBy("doc_id", "kind", "clauses", "clause", "alternative", "need")
        .agg(F.count_distinct("trigram").alias("n"))
        .filter("n = need")
    )
    whole = met.groupBy("doc_id", "kind", "clauses").agg(F.count_distinct("clause").alias("n")).filter("n = clauses")
    return whole.groupBy("doc_id").agg(F.collect_set("kind").alias("kinds"))


def _bound(value: Column, use) -> Column:
    """``use`` of a value that is computed once, however often it is used."""
    return F.element_at(F.transform(F.array(value), use), 1)


def _placed(steps: Column, at: Column, order: int) -> Column:
    """The spans of a run of steps (gap, n, ok), the first of which begins at ``at``."""
    none = F.array().cast("array<struct<start:bigint,kind:int,end:bigint>>")

    def step(a, s):
        start, end = a["at"] + s["gap"], a["at"] + s["gap"] + s["n"]
        more = F.concat(a["got"], F.array(F.struct(start.alias("start"), F.lit(order).alias("kind"), end.alias("end"))))
        return F.struct(end.alias("at"), F.when(s["ok"], more).otherwise(a["got"]).alias("got"))

    return F.aggregate(steps, F.struct(at.alias("at"), none.alias("got")), step, lambda a: a["got"])


def _spans(rule: Rule, order: int, text: Column) -> Column:
    """The spans of one rule in a text that has a match: where pieces between matches end, in turn.

    Matches are taken in runs, so that the cost grows hardly faster than their
    number: first how long each run is, then where each begins, then its spans.
    """
    p = F.lit(rule.pattern)
    found = F.regexp_extract_all(text, p, F.lit(0))
    judged = F.regexp_extract_all(text, p, F.lit(rule.judged))
    sized = F.zip_with(found, judged, lambda m, g: F.struct(F.length(m).cast("bigint").alias("n"), (F.length(g) >= rule.least).alias("ok")))
    steps = F.zip_with(
        F.split(text, rule.pattern, -1), sized, lambda gap, m: F.struct(F.length(gap).cast("bigint").alias("gap"), m["n"].alias("n"), m["ok"].alias("ok"))
    )
    steps = F.filter(steps, lambda s: s["n"].isNotNull())
    zero = F.lit(0).cast("bigint")

    def cut(all_of):
        runs = F.sequence(F.lit(0), F.floor((F.size(all_of) - 1) / RUN).cast("int"))
        return F.when(F.size(all_of) > 0, F.transform(runs, lambda i: F.slice(all_of, i * RUN + 1, F.lit(RUN)))).otherwise(F.array().cast("array<array<struct<gap:bigint,n:bigint,ok:boolean>>>"))

    def place(runs):
        sizes = F.transform(runs, lambda r: F.aggregate(r, zero, lambda a, s: a + s["gap"] + s["n"]))
        begins = F.aggregate(
            sizes, F.struct(zero.alias("at"), F.array().cast("array<bigint>").alias("got")),
            lambda a, n: F.struct((a["at"] + n).alias("at"), F.concat(a["got"], F.array(a["at"])).alias("got")), lambda a: a["got"],
        )
        return F.flatten(F.zip_with(runs, begins, lambda r, at: _placed(r, at, order)))

    return _bound(_bound(steps, cut), place)


def scan(docs: DataFrame, rules=RULES) -> DataFrame:
    """(row, found): the rows of ``docs`` whole, and for each kind its spans, arrays of (start, kind, end).

    The rules that a text satisfies are few and slim; they are broadcast to the
    texts if their bytes are counted and few.
    """
    asked = sorted({r[-1] for r in plan(rules)})
    hits = small(settle(candidates(postings(docs, asked), rules))).select(F.struct("*").alias("hit"))
    df = docs.select(F.struct("*").alias("row")).join(hits, F.col("row.doc_id").eqNullSafe(F.col("hit.doc_id")), "left")
    text = F.coalesce(F.col("row.text").cast("string"), F.lit(""))
    none = F.array().cast("array<struct<start:bigint,kind:int,end:bigint>>")
    indexed = {r[0] for r in plan(rules)}
    per = []
    for i, rule in enumerate(rules):
        may = F.coalesce(F.array_contains("hit.kinds", rule.kind), F.lit(False)) if rule.kind in indexed else F.lit(True)
        per.append(F.when(may & F.rlike(text, F.lit(rule.pattern)), _spans(rule, i, text)).otherwise(none).alias(rule.kind))
    return df.select("row", F.struct(*per).alias("found"))


def written(spans: Column, rules=RULES) -> Column:
    kinds = F.array(*[F.lit(r.kind) for r in rules])
    return F.array_join(
        F.transform(F.array_sort(spans), lambda s: F.concat_ws(":", F.element_at(kinds, s["kind"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ","
    )


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select(
        "row.doc_id",
        *[F.size(f"found.{k}").cast("bigint").alias(f"n_{k}") for k in BASE],
        F.sha2(written(F.concat(*[F.col(f"found.{k}") for k in BASE])), 256).alias("base_sha256"),
        written(F.concat(*[F.col(f"found.{r.kind}") for r in RULES])).alias("spans"),
    )


def _oracle() -> str:
    q = lambda p: "'" + p.replace("'", "''") + "'"
    parts = " UNION ALL ".join(
        f"""SELECT doc_id, '{r.kind}' AS kind, {i} AS ord, unnest(generate_series(1, len(m))) AS i, m, g, s, {r.least} AS least FROM
  (SELECT doc_id, regexp_extract_all(text, {q(r.pattern)}) AS m, regexp_extract_all(text, {q(r.pattern)}, {r.judged}) AS g,
          string_split_regex(text, {q(r.pattern)}) AS s FROM d WHERE regexp_matches(text, {q(r.pattern)}))"""
        for i, r in enumerate(RULES)
    )
    counts = ", ".join(f"count(*) FILTER (kind = '{k}') AS n_{k}" for k in BASE)
    line = "kind || ':' || a || ':' || b"
    return f"""WITH d AS (SELECT doc_id, coalesce(text, '') AS text FROM documents), hits AS ({parts}),
placed AS (SELECT doc_id, kind, ord, len(m[i]) AS n,
  (list_sum(list_transform(s[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i-1], lambda x: length(x))), 0))::BIGINT AS a FROM hits WHERE length(g[i]) >= least),
spans AS (SELECT doc_id, kind, ord, a, a + n AS b FROM placed),
per AS (SELECT doc_id, {counts}, string_agg({line}, ',' ORDER BY a, ord) FILTER (kind IN ('assign', 'access', 'hex')) AS base, string_agg({line}, ',' ORDER BY a, ord) AS spans FROM spans GROUP BY doc_id)
SELECT d.doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex,
  sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans FROM d LEFT JOIN per USING (doc_id)"""


QUERIES = {"op6_secret_scan": op6_secret_scan}
ORACLES = {"op6_secret_scan": _oracle()}
