"""Secret scans through a trigram inverted index: Boolean trigram queries out of each pattern, postings intersected, candidates verified. JVM only."""

from __future__ import annotations

import re._constants as rc
import re._parser as rp
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from meshagg.llm.shared import materialise, table


@dataclass(frozen=True)
class Rule:
    """``pattern`` is matched leftmost and without overlap; matches whose ``group`` has fewer than ``least`` characters are dropped."""

    kind: str
    pattern: str
    least: int
    group: int = 0
    any_case: bool = False


# The three kinds of the contract, in their order.
RULES = (
    Rule("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 8, 2, True),
    Rule("access", r"AKIA[A-Z0-9]+", 16),
    Rule("hex", r"[0-9a-f]{32,}", 32),  # the same spans as runs of any length of which those under 32 are dropped
)

Query = tuple  # ("all",) | ("tri", t) | ("and", q...) | ("or", q...)
ALL: Query = ("all",)


def _both(*parts: Query) -> Query:
    own = {p for q in parts if q != ALL for p in (q[1:] if q[0] == "and" else (q,))}
    return ALL if not own else next(iter(own)) if len(own) == 1 else ("and", *sorted(own))


def _either(parts: list[Query]) -> Query:
    own = set(parts)
    return ALL if ALL in own else next(iter(own)) if len(own) == 1 else ("or", *sorted(own))


def _grams(words: set[str]) -> Query:
    """What a text must hold if it holds one of the words."""
    return _either([_both(*[("tri", w[i : i + 3]) for i in range(len(w) - 2)]) for w in words])


def _analyse(tree, most: int = 64) -> tuple[set[str] | None, Query]:
    """(the strings a pattern stands for if they are few, what its matches must hold besides)."""
    run: set[str] | None = {""}
    need: list[Query] = []

    def close() -> None:
        nonlocal run
        if run is not None:
            need.append(_grams(run))
        run = {""}

    whole = True
    for op, arg in tree:
        exact: set[str] | None = None
        query = ALL
        if op is rc.LITERAL:
            exact = {chr(arg)}
        elif op is rc.SUBPATTERN:
            exact, query = _analyse(arg[3], most)
        elif op is rc.BRANCH:
            sides = [_analyse(x, most) for x in arg[1]]
            if all(s[0] is not None for s in sides):
                exact = set().union(*(s[0] for s in sides))
            query = _either([_both(q, _grams(s) if s is not None else ALL) for s, q in sides])
        elif op in (rc.MAX_REPEAT, rc.MIN_REPEAT):
            lo, hi, body = arg
            inner, within = _analyse(body, most)
            if lo == 0 and hi == 1 and inner is not None:
                exact = inner | {""}
            elif lo:
                query = _both(within, _grams(inner) if inner is not None else ALL)
        if exact is not None and len(exact) * len(run) <= most:
            run = {a + b for a in run for b in exact}
        else:
            whole = False
            close()
        need.append(query)
    if whole:
        return run, _both(*need)
    close()
    return None, _both(*need)


def trigram_query(rule: Rule) -> Query:
    """The Boolean trigram query that every match of a rule satisfies; lower case if the rule takes either case."""
    exact, query = _analyse(rp.parse(rule.pattern))
    query = _both(query, _grams(exact) if exact is not None else ALL)
    return query


def trigrams(query: Query) -> set[str]:
    return {query[1]} if query[0] == "tri" else set().union(*map(trigrams, query[1:])) if query != ALL else set()


def _holds(query: Query, case: str) -> Column:
    if query[0] == "tri":
        return F.array_contains("grams", case + query[1])
    out = None
    for q in query[1:]:
        c = _holds(q, case)
        out = c if out is None else (out & c if query[0] == "and" else out | c)
    return out


def _bind(value: Column, body) -> Column:
    """``body`` of a value that is computed once, however often the body uses it."""
    return F.transform(F.array(value), body)[0]


#: Matches a block: arrays that grow by one span at a time stay this short, so a text full of matches takes linear time.
BLOCK = 256


def _spans(text: Column, rule: Rule, order: int) -> Column:
    """Array of (start, kind order, end, kind) of the matches of a rule, in code points."""
    rx = ("(?i)" if rule.any_case else "") + rule.pattern
    matches = F.regexp_extract_all(text, F.lit(rx), F.lit(0))
    held = F.regexp_extract_all(text, F.lit(rx), F.lit(rule.group))
    gaps = F.split(text, rx, -1)
    rows = F.zip_with(F.zip_with(gaps, matches, lambda g, m: F.struct(F.length(g).alias("gap"), F.length(m).alias("size"))), held, lambda x, h: F.struct(x["gap"].alias("gap"), x["size"].alias("size"), F.length(h).alias("kept")))
    none = F.array().cast("array<struct<start:int,nth:int,end:int,kind:string>>")

    def step(acc, x):
        start = acc["at"] + x["gap"]
        end = start + x["size"]
        span = F.struct(start.alias("start"), F.lit(order).alias("nth"), end.alias("end"), F.lit(rule.kind).alias("kind"))
        return F.struct(end.alias("at"), F.when(x["kept"] >= rule.least, F.concat(acc["out"], F.array(span))).otherwise(acc["out"]).alias("out"))

    def blocks(r):
        last = F.greatest(F.floor((F.size(r) - 1) / BLOCK), F.lit(0)).cast("int")
        return F.transform(F.sequence(F.lit(0), last), lambda i: F.slice(r, i * BLOCK + 1, BLOCK))

    def starts(parts):
        width = lambda part: F.aggregate(part, F.lit(0), lambda acc, x: acc + x["gap"] + x["size"])
        return F.slice(F.aggregate(parts, F.array(F.lit(0)), lambda acc, part: F.concat(acc, F.array(F.element_at(acc, -1) + width(part)))), 1, F.size(parts))

    def located(part, at):
        return F.aggregate(part, F.struct(at.alias("at"), none.alias("out")), step, lambda acc: acc["out"])

    held_once = F.filter(rows, lambda x: x["size"].isNotNull())
    found = _bind(held_once, lambda r: _bind(blocks(r), lambda parts: F.flatten(F.zip_with(parts, starts(parts), located))))
    return F.when(F.regexp_like(text, F.lit(rx)), found).otherwise(none)


def build_postings(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """``(gram, doc_id)``: the documents that hold each trigram any rule asks for; ``i:`` marks trigrams of folded text."""
    asked = sorted({("i:" if r.any_case else "c:") + (t.lower() if r.any_case else t) for r in rules for t in trigrams(trigram_query(r))})
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = docs.select("doc_id", text.alias("text"), F.lower(text).alias("folded"))
    held = F.array_compact(F.array(*[F.when(F.contains("folded" if g[0] == "i" else "text", F.lit(g[2:])), F.lit(g)) for g in asked]))
    return rows.select("doc_id", F.explode(held).alias("gram"))


def find_secrets(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """``docs(doc_id, text, ...)`` -> ``(doc_id, n_<kind>..., base_sha256, spans)`` for every row.

    Postings of the trigrams that the rules ask for are written to the shared folder, gathered by document (a document
    has one posting a trigram, so no group is hot) and put through each rule's Boolean query; only candidates are
    matched against the pattern. A rule without a mandatory trigram matches every text. Null and empty texts have no
    spans; an empty table gives no rows; rows with one id share their postings, which only adds candidates; rows without
    an id have no postings and are all candidates; further columns are ignored.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    asked = {r.kind: trigram_query(r) for r in rules}
    postings = materialise(build_postings(docs.where("doc_id is not null"), rules), "postings")
    hits = postings.groupBy("doc_id").agg(F.collect_set("gram").alias("grams"))
    flag = {r.kind: F.lit(True) if asked[r.kind] == ALL else _holds(_lower(asked[r.kind]) if r.any_case else asked[r.kind], "i:" if r.any_case else "c:") for r in rules}
    able = [r for r in rules if asked[r.kind] != ALL]
    some = hits.select("doc_id", *[flag[r.kind].alias(f"may_{r.kind}") for r in able])
    if able:
        some = some.where(" or ".join(f"may_{r.kind}" for r in able))
    rows = docs.join(some.hint("merge"), "doc_id", "left")  # one plan at every size: texts are sorted by id, never broadcast against
    rows = rows.withColumn("text", F.coalesce("text", F.lit("")))
    none = F.array().cast("array<struct<start:int,nth:int,end:int,kind:string>>")
    for i, r in enumerate(rules):
        spans = _spans(F.col("text"), r, i)
        rows = rows.withColumn(f"at_{r.kind}", spans if r not in able else F.when(F.col(f"may_{r.kind}") | F.col("doc_id").isNull(), spans).otherwise(none))
    told = F.array_join(F.transform(F.array_sort(F.concat(*[F.col(f"at_{r.kind}") for r in rules])), lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    rows = rows.withColumn("spans", told)
    return rows.select("doc_id", *[F.size(f"at_{r.kind}").cast("long").alias(f"n_{r.kind}") for r in rules], F.sha2("spans", 256).alias("base_sha256"), "spans")


def _lower(query: Query) -> Query:
    return ("tri", query[1].lower()) if query[0] == "tri" else (query[0], *map(_lower, query[1:]))


def op3_secret_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_secrets(table(spark, sf_dir, "documents"))


def _sql() -> str:
    cols, kinds = [], []
    for i, r in enumerate(RULES):
        rx = (("(?i)" if r.any_case else "") + r.pattern).replace("'", "''")
        cols.append(f"regexp_extract_all(text, '{rx}', 0) AS m{i}, regexp_extract_all(text, '{rx}', {r.group}) AS k{i}, regexp_split_to_array(text, '{rx}') AS g{i}")
        at = f"list_sum([length(x) FOR x IN list_slice(g{i}, 1, j)])::BIGINT + coalesce(list_sum([length(x) FOR x IN list_slice(m{i}, 1, j - 1)]), 0)::BIGINT"
        kinds.append(f"[{{'s': {at}, 'o': {i}, 'e': {at} + length(m{i}[j]), 'k': '{r.kind}'}} FOR j IN range(1, len(m{i}) + 1) IF length(k{i}[j]) >= {r.least}] AS a{i}")
    told = "array_to_string([x.k || ':' || x.s || ':' || x.e FOR x IN list_sort(list_concat(list_concat(a0, a1), a2))], ',')"
    return f"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS text FROM documents), m AS (SELECT doc_id, {", ".join(cols)} FROM t),
a AS (SELECT doc_id, {", ".join(kinds)} FROM m), s AS (SELECT *, coalesce({told}, '') AS spans FROM a)
SELECT doc_id, len(a0)::BIGINT AS n_assign, len(a1)::BIGINT AS n_access, len(a2)::BIGINT AS n_hex, sha256(spans) AS base_sha256, spans FROM s
"""


SQL = _sql()
