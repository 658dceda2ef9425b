"""Secret scan over a trigram inverted index, with DataFrame operations only.

Each rule's regular expression yields a Boolean query over trigrams that every match holds. The
index keeps, in shards of bounded size, the documents of each trigram that some query names; the
queries intersect and unite postings, and only candidates are verified by the expression itself.
A rule without mandatory trigrams (long hexadecimal strings) scans every text.

An index may be kept as a table and used again, by other rules too whose trigrams it holds.

Edge cases: null text counts as empty and has no span; rows without a doc_id are in no posting and
scanned whole by every rule; repeated rows give repeated results, and texts of one doc_id are
candidates together; very long texts are scanned whole; an empty table gives no rows; other columns
are ignored.
"""

from __future__ import annotations

import math
import re
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.llm import common, spans

#: Documents of a shard of the index, so that a posting list stays bounded.
SHARD_DOCS = 50_000
#: Candidates up to which they are broadcast to the texts; beyond it both are shuffled.
BROADCAST_ROWS = 1_000_000
#: Alternatives of a literal that are followed before the query gives up on it.
LITERALS = 32


@dataclass(frozen=True)
class Rule:
    kind: str
    pattern: str
    #: Group whose length counts, and the least length.
    group: int = 0
    least: int = 1


#: Fixed values of the contract.
BASE = [
    Rule("assign", r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    Rule("access", r"AKIA[A-Z0-9]{16,}"),
    Rule("hex", r"[0-9a-f]{24,}"),
]
#: Further public credential formats.
MORE = [
    Rule("private_key", r"-----BEGIN [A-Z ]{0,30}PRIVATE KEY-----"),
    Rule("code_host", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("chat_token", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("cloud_key", r"AIza[0-9A-Za-z_-]{35}"),
    Rule("web_token", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
    Rule("url_login", r"[a-z]{2,12}://[A-Za-z0-9._%-]{1,64}:[^\x00-\x20/@]{1,64}@"),
]
RULES = BASE + MORE


def trigram_query(pattern: str):
    """A tree over lower-case trigrams that every match of the pattern satisfies: ('and', parts),
    ('or', parts), a trigram, or True where nothing is mandatory."""
    import re._constants as op
    import re._parser as parser

    def every(parts):
        parts = {x if isinstance(x, str) else x for x in parts if x is not True}
        return True if not parts else next(iter(parts)) if len(parts) == 1 else ("and", tuple(sorted(parts, key=str)))

    def some(parts):
        parts = set(parts)
        return True if True in parts else next(iter(parts)) if len(parts) == 1 else ("or", tuple(sorted(parts, key=str)))

    def of(literals):
        return some(every(x[i : i + 3] for i in range(len(x) - 2)) for x in literals)

    def exact(item):
        """All strings that an item matches, or None if they are too many."""
        kind, arg = item
        if kind is op.LITERAL:
            return {chr(arg).lower()}
        if kind is op.IN:
            out = set()
            for k, v in arg:
                if k is op.LITERAL:
                    out.add(chr(v).lower())
                elif k is op.RANGE and v[1] - v[0] < LITERALS:
                    out |= {chr(c).lower() for c in range(v[0], v[1] + 1)}
                else:
                    return None
            return out if len(out) <= 8 else None
        if kind is op.SUBPATTERN:
            return strings(arg[3])
        if kind is op.BRANCH:
            sets = [strings(x) for x in arg[1]]
            return None if None in sets else set().union(*sets)
        if kind in (op.MAX_REPEAT, op.MIN_REPEAT, op.POSSESSIVE_REPEAT) and arg[:2] == (0, 1):
            inner = strings(arg[2])
            return None if inner is None else inner | {""}
        return None

    def strings(seq):
        out = {""}
        for item in seq:
            found = exact(item)
            if found is None or len(out) * len(found) > LITERALS:
                return None
            out = {a + b for a in out for b in found}
        return out

    def query(seq):
        parts, run = [], {""}
        for item in seq:
            found = exact(item)
            if found is not None and len(run) * len(found) <= LITERALS:
                run = {a + b for a in run for b in found}
                continue
            parts.append(of(run))
            run = found if found is not None and len(found) <= LITERALS else {""}
            kind, arg = item
            if found is None and kind is op.SUBPATTERN:
                parts.append(query(arg[3]))
            elif found is None and kind is op.BRANCH:
                parts.append(some(query(x) for x in arg[1]))
            elif found is None and kind in (op.MAX_REPEAT, op.MIN_REPEAT, op.POSSESSIVE_REPEAT) and arg[0] >= 1:
                parts.append(query(arg[2]))
        parts.append(of(run))
        return every(parts)

    return query(parser.parse(pattern))


def trigrams(query) -> set[str]:
    return set() if query is True else {query} if isinstance(query, str) else set().union(*map(trigrams, query[1]))


def build_index(docs: DataFrame, vocabulary: list[str], shards: int) -> DataFrame:
    """Postings shard, trigram, docs (ids in ascending order) of the trigrams named, folded to lower case."""
    held = F.filter(F.lit(vocabulary), lambda t: F.contains(F.col("folded"), t))
    return (
        common.doc_text(docs)
        .select("doc_id", F.lower("text").alias("folded"))
        .select("doc_id", F.pmod(F.xxhash64("doc_id"), F.lit(shards)).alias("shard"), F.explode(held).alias("trigram"))
        .groupBy("shard", "trigram")
        .agg(F.array_sort(F.collect_set("doc_id")).alias("docs"))
    )


def candidates(index: DataFrame, queries: dict[str, object]) -> DataFrame:
    """doc_id and rules (names whose query its trigrams satisfy)."""
    names = sorted(set().union(*map(trigrams, queries.values())))
    empty = F.array().cast("array<long>")
    by_shard = index.groupBy("shard").agg(*[F.coalesce(F.first(F.when(F.col("trigram") == t, F.col("docs")), ignorenulls=True), empty).alias(f"p{i}") for i, t in enumerate(names)])

    def answer(q):
        if isinstance(q, str):
            return F.col(f"p{names.index(q)}")
        parts = [answer(x) for x in q[1]]
        out = parts[0]
        for x in parts[1:]:
            out = F.array_intersect(out, x) if q[0] == "and" else F.array_union(out, x)
        return out

    rows = by_shard.select(F.explode(F.array(*[F.struct(F.lit(k).alias("rule"), answer(q).alias("docs")) for k, q in queries.items()])).alias("r"))
    return rows.select("r.rule", F.explode("r.docs").alias("doc_id")).groupBy("doc_id").agg(F.collect_set("rule").alias("rules"))


def _long_enough(found, least: int):
    return F.filter(found, lambda s: F.length(s["tail"]) >= least)


def index_of(docs: DataFrame, rules: list[Rule] = RULES) -> DataFrame:
    """The index that the rules' queries need, as a table in the shared folder."""
    named = sorted(set().union(*(trigrams(q) for r in rules if (q := trigram_query(r.pattern)) is not True)))
    shards = max(1, math.ceil(docs.count() / SHARD_DOCS))
    return common.written(build_index(docs.where("doc_id is not null"), named, shards), "secret-index")


def scan(docs: DataFrame, rules: list[Rule] = RULES, index: DataFrame | None = None) -> DataFrame:
    """doc_id and, by kind, the array of spans (start, end, text, tail). index: one that was kept, over
    the same documents, with the trigrams of these rules."""
    text = common.doc_text(docs)
    queries = {r.kind: q for r in rules if (q := trigram_query(r.pattern)) is not True}
    if queries:
        found = common.written(candidates(index_of(docs, rules) if index is None else index, queries), "secret-candidates")
        found = found.withColumnRenamed("doc_id", "candidate")
        few = found.count() <= BROADCAST_ROWS
        text = text.join(F.broadcast(found) if few else found, F.col("doc_id") == F.col("candidate"), "left")
    columns = []
    for r in rules:
        test = f"doc_id is null or array_contains(rules, '{r.kind}')" if r.kind in queries else "true"
        found = spans.matches("text", r.pattern, r.group, f"coalesce({test}, false)")
        columns.append(_long_enough(found, r.least).alias(r.kind))
    return text.select("doc_id", *columns)


def op4_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    base, every = [r.kind for r in BASE], [r.kind for r in RULES]
    out = scan(common.table(spark, sf_dir, "documents"))
    return out.select(
        "doc_id", *[F.size(k).cast("long").alias(f"n_{k}") for k in base], F.sha2(spans.listed(base, by_start=True), 256).alias("base_sha256"), spans.listed(every, by_start=True).alias("spans")
    )


def _sql_spans(rule: Rule, i: int) -> str:
    """DuckDB: list of (start, kind's place, text) of a rule's matches, from gaps and matches as above."""
    p = rule.pattern.replace("'", "''")
    tail = f"regexp_extract_all(x, '{p}', {rule.group})"
    return f"""(select list_filter(list_transform(range(1, len(m) + 1), lambda i: {{'a': list_sum(list_transform(g[1:i], lambda y: length(y))) + coalesce(list_sum(list_transform(m[1:i-1], lambda y: length(y))), 0), 'b': {i}, 'n': length(m[i]), 'ok': length(t[i]) >= {rule.least}}}), lambda s: s.ok)
      from (select regexp_extract_all(x, '{p}') as m, string_split_regex(x, '{p}') as g, {tail} as t))"""


def _sql() -> str:
    kinds = "[" + ", ".join(f"'{r.kind}'" for r in RULES) + "]"
    listed = f"array_to_string(list_transform(list_sort({{}}), lambda s: {kinds}[s.b + 1] || ':' || cast(s.a as bigint) || ':' || cast(s.a + s.n as bigint)), ',')"
    columns = ", ".join(f"{_sql_spans(r, i)} as k{i}" for i, r in enumerate(RULES))
    base = " || ".join(f"k{i}" for i in range(len(BASE)))
    every = " || ".join(f"k{i}" for i in range(len(RULES)))
    return f"""
with texts as (select doc_id, coalesce(text, '') as x from documents),
found as (select doc_id, {columns} from texts)
select doc_id, {", ".join(f"cast(len(k{i}) as bigint) as n_{r.kind}" for i, r in enumerate(BASE))},
  sha256({listed.format(base)}) as base_sha256, {listed.format(every)} as spans from found
"""


OP4_SQL = _sql()
