"""Secret scans with a trigram index: Boolean trigram queries derived from the rules, intersected, then verified.

Each rule's regular expression is parsed and turned into a Boolean query over trigrams that every match must hold: an AND
of ORs of trigram sets. The inverted index has a posting (trigram, row) for each trigram that some query names and each row
that holds it. A rule's postings are intersected by counting: a set is held by the rows that have as many of its trigrams
as it has, a clause by those of any of its sets, a query by those of all its clauses. Postings carry no text and are
counted before they are shuffled by row, so a frequent trigram gathers nothing. Only the rows found are verified, by the
expression itself; a rule without mandatory trigrams scans every text.

Defined cases: a null text is an empty one and has no spans; repeated rows and null ids each have their row; an empty table
gives no rows; matches of a kind are leftmost and don't overlap, spans of one start go by the order of the rules; very long
texts are read whole; further columns are ignored.

All of the query path is DataFrame expressions.
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from goodcrawl.llm.common import bounded, documents, numbered, scratch, settled, stored

try:  # Python's own parser of regular expressions
    from re import _parser as sre
except ImportError:  # pragma: no cover
    import sre_parse as sre


@dataclass(frozen=True)
class Rule:
    """A kind of secret. A match counts if its group ``group`` has ``least`` characters or more."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 0


# The three base kinds, in their order.
BASE = (
    Rule("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 12),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 18),
    Rule("hex", r"[0-9a-f]{16,}"),  # [0-9a-f]+ of 16 characters or more: a run is taken whole either way
)
#: Kinds added to the base.
MORE = (
    Rule("private_key", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("forge_token", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("chat_token", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("web_token", r"eyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]*"),
)
RULES = BASE + MORE
#: Strings that a part of an expression may stand for, at most, to be spelled out.
SPELLED = 64


def _spell(parsed) -> tuple[set[str] | None, list[set[str]]]:
    """All strings of a parsed sequence (None: too many), and the string sets that its matches must each hold one of."""
    runs: list[set[str]] = []
    now: set[str] | None = {""}

    def cut() -> None:
        nonlocal now
        if now is not None:
            runs.append(now)
        now = {""}

    whole = True
    for op, arg in parsed:
        name, own, inner = str(op), None, []
        if name == "LITERAL":
            own = {chr(arg).lower()}
        elif name == "IN" and all(str(o) in ("LITERAL", "RANGE") for o, _ in arg):
            chars = {chr(x) for o, a in arg for x in ([a] if str(o) == "LITERAL" else range(a[0], a[1] + 1))}
            own = {c.lower() for c in chars} if len(chars) <= 8 else None
        elif name == "SUBPATTERN":
            own, inner = _spell(arg[-1])
        elif name == "BRANCH":
            parts = [_spell(p) for p in arg[1]]
            own = set().union(*[s for s, _ in parts]) if all(s is not None for s, _ in parts) else None
            own = own if own is not None and len(own) <= SPELLED else None
        elif name in ("MAX_REPEAT", "MIN_REPEAT"):
            low, high, body = arg
            strings, inner = _spell(body)
            if strings is not None and high == 1:
                own, inner = strings | ({""} if low == 0 else set()), []
            elif strings is not None and low >= 1 and low == high and len(strings) ** low <= SPELLED:
                own, inner = {"".join(p) for p in product(strings, repeat=low)}, []
            elif low == 0:
                inner = []
        elif name == "AT":
            own = {""}
        joined = {a + b for a in now for b in own} if own is not None else None
        if joined is not None and len(joined) <= SPELLED:
            now = joined
        else:
            whole = False
            cut()
            runs += inner
            if own is not None:
                now = own
    if not whole:
        cut()
        return None, runs
    return now, []


def trigram_query(pattern: str) -> list[list[frozenset[str]]]:
    """AND of ORs of trigram sets, lower case; empty: no mandatory trigrams, so the rule scans every text."""
    strings, runs = _spell(sre.parse(pattern))
    clauses = []
    for run in [strings] if strings is not None else runs:
        sets = {frozenset(s[i : i + 3] for i in range(len(s) - 2)) for s in run}
        if frozenset() not in sets:
            clauses.append(sorted((s for s in sets if not any(o < s for o in sets)), key=sorted))
    return clauses


class TrigramIndex:
    """Postings of the trigrams that the rules' queries name, and their intersection."""

    def __init__(self, rules=RULES):
        self.rules = rules
        self.queries = {r.kind: trigram_query(r.pattern) for r in rules}
        self.trigrams = sorted({t for q in self.queries.values() for clause in q for s in clause for t in s})

    def scans_all(self, kind: str) -> bool:
        return not self.queries[kind]

    def postings(self, rows: DataFrame, key: str, text: str = "text") -> DataFrame:
        """(trigram, key) of every row."""
        low = rows.select(key, F.lower(F.col(text)).alias("_low"))
        held = F.filter(F.array(*[F.lit(t) for t in self.trigrams]), lambda t: F.contains(F.col("_low"), t))
        return low.select(key, F.explode(held).alias("trigram")).select("trigram", key)

    def needs(self, spark: SparkSession) -> DataFrame:
        """trigram, kind, clause, alt, size, clauses: the queries as a table, a row for each trigram of each set; constants."""
        rows = [F.struct(F.lit(t).alias("trigram"), F.lit(kind).alias("kind"), F.lit(i).alias("clause"), F.lit(j).alias("alt"), F.lit(len(s)).alias("size"), F.lit(len(q)).alias("clauses")) for kind, q in self.queries.items() for i, clause in enumerate(q) for j, s in enumerate(clause) for t in sorted(s)]
        return spark.range(1).select(F.explode(F.array(*rows)).alias("r")).select("r.*")

    def candidates(self, postings: DataFrame, key: str) -> DataFrame:
        """key, kinds: the rows whose postings satisfy a rule's query, and these rules."""
        met = postings.join(F.broadcast(self.needs(postings.sparkSession)), "trigram")
        sets = met.groupBy(key, "kind", "clause", "alt", "size", "clauses").agg(F.count("*").alias("n")).where("n = size")
        clauses = sets.groupBy(key, "kind", "clauses").agg(F.count_distinct("clause").alias("n")).where("n = clauses")
        return clauses.groupBy(key).agg(F.collect_set("kind").alias("kinds"))


def _spans(rule: Rule, order: int, text: Column, matches: Column, gaps: Column, values: Column) -> Column:
    """Structs (start, order, kind, end) of the matches that count: lengths of gaps and matches in turn, added up."""
    empty = F.expr("CAST(array() AS ARRAY<STRUCT<start: INT, order: INT, kind: STRING, end: INT>>)")

    def add(state: Column, i: Column) -> Column:
        start = state["at"] + F.length(F.get(gaps, i))
        end = start + F.length(F.get(matches, i))
        one = F.struct(start.alias("start"), F.lit(order).alias("order"), F.lit(rule.kind).alias("kind"), end.alias("end"))
        counts = F.length(F.get(values, i)) >= rule.least
        return F.struct(end.alias("at"), F.when(counts, F.concat(state["spans"], F.array(one))).otherwise(state["spans"]).alias("spans"))

    steps = F.when(F.size(matches) > 0, F.sequence(F.lit(0), F.size(matches) - 1)).otherwise(F.expr("CAST(array() AS ARRAY<INT>)"))
    return F.aggregate(steps, F.struct(F.lit(0).alias("at"), empty.alias("spans")), add, lambda s: s["spans"])


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rules=RULES) -> DataFrame:
    """id, and ``spans``: array of (start, order, kind, end) by start, then by the order of the rules; code points, end exclusive.

    Matches of a kind are leftmost and don't overlap; kinds may. A null or empty text has no spans. Rows stay as many as
    they are.
    """
    index = TrigramIndex(rules)
    rows = numbered(docs, {"_id": id_col, "_t": F.coalesce(docs[text_col], F.lit(""))}, "secret-rows")
    postings = stored(index.postings(rows, "rid", "_t"), "secret-postings")
    named = stored(index.candidates(postings, "rid"), "secret-candidates")
    rows = rows.join(bounded(named), "rid", "left")
    none = F.expr("CAST(array() AS ARRAY<STRING>)")
    found, text = [], F.col("_t")
    for r in rules:
        hit = F.lit(True) if index.scans_all(r.kind) else F.coalesce(F.array_contains("kinds", r.kind), F.lit(False))
        found.append(F.when(hit, F.regexp_extract_all(text, F.lit(r.pattern), F.lit(0))).otherwise(none).alias(f"_m_{r.kind}"))
    rows = rows.select("_id", "_t", *found)
    more = []
    for r in rules:
        some = F.size(f"_m_{r.kind}") > 0
        more.append(F.when(some, F.split(text, r.pattern, -1)).otherwise(none).alias(f"_g_{r.kind}"))
        if r.group:
            more.append(F.when(some, F.regexp_extract_all(text, F.lit(r.pattern), F.lit(r.group))).otherwise(none).alias(f"_v_{r.kind}"))
    rows = rows.select("*", *more)
    kinds = [_spans(r, i, text, F.col(f"_m_{r.kind}"), F.col(f"_g_{r.kind}"), F.col(f"_v_{r.kind}" if r.group else f"_m_{r.kind}")) for i, r in enumerate(rules)]
    return rows.select(F.col("_id").alias(id_col), F.array_sort(F.concat(*kinds)).alias("spans"))


def joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def redacted(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rules=RULES) -> DataFrame:
    """id and text with each found span replaced by its kind in brackets; of overlapping spans the first one is replaced."""
    rows = docs.select(docs[id_col].alias(id_col), docs[text_col].alias("text"))
    found = scan(rows.withColumn("_row", F.struct(id_col, "text")), "_row", "text", rules)

    def put(state: Column, s: Column) -> Column:
        whole = F.struct(F.concat(state["text"], F.substring(F.col("_row.text"), state["at"] + 1, s["start"] - state["at"]), F.lit("["), s["kind"], F.lit("]")).alias("text"), s["end"].alias("at"))
        return F.when(s["start"] >= state["at"], whole).otherwise(state)

    start = F.struct(F.lit("").alias("text"), F.lit(0).alias("at"))
    tail = lambda s: F.concat(s["text"], F.substring(F.col("_row.text"), s["at"] + 1, F.length(F.col("_row.text"))))
    return found.select(F.col(f"_row.`{id_col}`").alias(id_col), F.aggregate("spans", start, put, tail).alias("text"))


def op9_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans of every row of ``documents``."""
    with scratch() as own:
        found = scan(documents(spark, sf_dir))
        base = F.filter("spans", lambda s: s["order"] < len(BASE))
        found = found.select("doc_id", "spans", base.alias("base"))
        count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
        out = found.select("doc_id", *[count(r.kind) for r in BASE], F.sha2(joined(F.col("base")), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))
        return settled(out, "secret-result", own)


def oracle() -> str:
    """DuckDB SQL for op9_secret_scan."""
    parts = []
    for i, r in enumerate(RULES):
        p = "'" + r.pattern.replace("'", "''") + "'"
        parts.append(f"SELECT n, t, {i} AS o, '{r.kind}' AS kind, {r.least} AS least, string_split_regex(t, {p}) AS g, regexp_extract_all(t, {p}, 0) AS m, regexp_extract_all(t, {p}, {r.group}) AS v FROM d")
    return f"""
WITH d AS (SELECT row_number() OVER () AS n, doc_id, coalesce(text, '') AS t FROM documents),
k AS ({" UNION ALL ".join(parts)}),
e AS (SELECT n, o, kind, least, g, m, v, unnest(range(1, len(m) + 1)) AS i FROM k WHERE len(m) > 0),
s AS (SELECT n, o, kind, length(m[i]) AS len, coalesce(list_sum(list_transform(g[1:i], lambda x: length(x))), 0)::BIGINT + coalesce(list_sum(list_transform(m[1:i - 1], lambda x: length(x))), 0)::BIGINT AS st FROM e WHERE length(v[i]) >= least),
a AS (SELECT n, count(*) FILTER (o = 0) AS n_assign, count(*) FILTER (o = 1) AS n_access, count(*) FILTER (o = 2) AS n_hex,
  string_agg(kind || ':' || st || ':' || (st + len), ',' ORDER BY st, o) FILTER (o < 3) AS base, string_agg(kind || ':' || st || ':' || (st + len), ',' ORDER BY st, o) AS spans FROM s GROUP BY n)
SELECT doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans
FROM d LEFT JOIN a USING (n)
"""
