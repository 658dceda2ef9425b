"""Chat formatting of reply trees, with DataFrame operations only.

A tree's messages name their parents. Iterative self-joins make every root-to-leaf path; paths are
ranked by the sum of their messages' scores and the chosen ones become one conversation each, with
a template that marks turns and escapes its own control strings, and a loss mask over assistant texts.

Edge cases: null text or role counts as empty; a missing parent makes a root; messages on a parent
cycle belong to no path and are left out; equal scores rank by the smaller leaf; repeated rows are
messages of their own; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from privcube.llm import common

#: Template: HEAD role COLON text TAIL for each turn.
HEAD, COLON, TAIL = "### ", ": ", "</turn>\n"
#: Control strings and their escapes; the escape character itself comes first.
ESCAPES = (("\\", "\\b"), ("###", "\\m"), ("</turn>", "\\e"), (": ", "\\c"))
#: Within a text the colon needs no escape: only the first one of a turn ends the role.
TEXT_ESCAPES = ESCAPES[:3]


def escape(c: Column, pairs=TEXT_ESCAPES) -> Column:
    for plain, coded in pairs:
        c = F.replace(c, F.lit(plain), F.lit(coded))
    return c


def unescape(c: Column, pairs=TEXT_ESCAPES) -> Column:
    for plain, coded in reversed(pairs):
        c = F.replace(c, F.lit(coded), F.lit(plain))
    return c


def _extended(nodes: DataFrame, which: Column, merge: dict[str, Column]) -> DataFrame:
    """nodes, where those of `which` are merged with the node that their `anc` names (columns up_...).
    Only they are joined; the others pass by."""
    up = nodes.select(*[F.col(c).alias(f"up_{c}") for c in nodes.columns])
    joined = nodes.where(which & F.col("anc").isNotNull()).join(up, (F.col("tree") == F.col("up_tree")) & (F.col("anc") == F.col("up_id")))
    return nodes.where(~which | F.col("anc").isNull()).unionByName(joined.select(*[merge.get(c, F.col(c)).alias(c) for c in nodes.columns]))


def reply_paths(messages: DataFrame) -> DataFrame:
    """tree, leaf, path: message ids from the root to each leaf.

    messages: tree, id, parent (null: root); (tree, id) unique. Depths and paths both come from
    self-joins that double what they cover, so a chain of n turns takes log n rounds. A path is
    built in blocks aligned to the depth; only leaves and ends of blocks stay between rounds, so
    the blocks together stay as large as the tree.
    """
    base = messages.select("tree", "id", "parent")
    up = base.select(F.col("tree").alias("t2"), F.col("id").alias("i2"))
    parents = base.select(F.col("tree").alias("t3"), F.col("parent").alias("i3")).where("i3 is not null").distinct()
    nodes = (
        base.join(up, (F.col("tree") == F.col("t2")) & (F.col("parent") == F.col("i2")), "left")
        .select("tree", "id", F.col("i2").alias("parent"))
        .join(parents, (F.col("tree") == F.col("t3")) & (F.col("id") == F.col("i3")), "left")
        .select("tree", "id", "parent", F.col("i3").isNull().alias("leaf"))
        .checkpoint()
    )
    rounds = math.ceil(math.log2(max(2, nodes.groupBy("tree").count().agg(F.max("count")).first()[0] or 0))) + 1
    depth = nodes.select("tree", "id", F.col("parent").alias("anc"), F.when(F.col("parent").isNull(), 0).otherwise(1).cast("long").alias("depth"))
    for _ in range(rounds):
        if depth.where("anc is not null").isEmpty():
            break
        depth = _extended(depth, F.lit(True), {"anc": F.col("up_anc"), "depth": F.col("depth") + F.col("up_depth")}).checkpoint()
    rooted = depth.where("anc is null").select(F.col("tree").alias("t4"), F.col("id").alias("i4"), "depth")
    blocks = (
        nodes.join(rooted, (F.col("tree") == F.col("t4")) & (F.col("id") == F.col("i4")))
        .select("tree", "id", F.col("parent").alias("anc"), "leaf", "depth", F.array("id").alias("path"))
        .checkpoint()
    )
    for k in range(rounds):
        if blocks.where("leaf and anc is not null").isEmpty():
            break
        upper = F.expr(f"(depth div {1 << k}) % 2 = 1")
        merged = _extended(blocks, upper, {"anc": F.col("up_anc"), "path": F.concat("up_path", "path")})
        blocks = merged.where(F.col("leaf") | (F.col("depth") % (2 << k) == (2 << k) - 1)).checkpoint()
    return blocks.where("leaf").select("tree", F.col("id").alias("leaf"), "path")


def ranked(paths: DataFrame, messages: DataFrame, best: int | None = None) -> DataFrame:
    """Paths as turns with their rank in the tree: tree, leaf, branch (1: highest score), turns
    (array of pos, role, text). best: how many branches of a tree stay, all if None."""
    said = messages.select(F.col("tree").alias("t2"), F.col("id").alias("i2"), "role", "text", F.coalesce("score", F.lit(0)).alias("score"))
    turns = (
        paths.select("tree", "leaf", F.posexplode("path").alias("pos", "id"))
        .join(said, (F.col("tree") == F.col("t2")) & (F.col("id") == F.col("i2")))
        .groupBy("tree", "leaf")
        .agg(F.array_sort(F.collect_list(F.struct("pos", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")))).alias("turns"), F.sum("score").alias("score"))
    )
    out = turns.withColumn("branch", F.row_number().over(W.partitionBy("tree").orderBy(F.desc("score"), "leaf")))
    return out if best is None else out.where(F.col("branch") <= best)


def formatted(branches: DataFrame) -> DataFrame:
    """branches (with turns) and formatted (the conversation's text) and loss (array of start, end:
    code points of assistant texts in it, end exclusive)."""
    heads = F.transform("turns", lambda t: F.concat(F.lit(HEAD), escape(t["role"], ESCAPES), F.lit(COLON)))
    bodies = F.transform("turns", lambda t: escape(t["text"]))
    sizes = F.zip_with("heads", "bodies", lambda h, b: F.length(h) + F.length(b) + len(TAIL))
    walk = F.expr(
        "aggregate(arrays_zip(heads, bodies, sizes, turns), "
        "named_struct('at', 0, 'loss', cast(array() as array<struct<start:int,end:int>>)), "
        "(a, x) -> named_struct('at', a.at + x.sizes, 'loss', if(x.turns.role = 'assistant', "
        "concat(a.loss, array(named_struct('start', a.at + length(x.heads), 'end', a.at + length(x.heads) + length(x.bodies)))), a.loss)), "
        "a -> a.loss)"
    )
    return (
        branches.withColumn("heads", heads)
        .withColumn("bodies", bodies)
        .withColumn("sizes", sizes)
        .withColumn("loss", walk)
        .withColumn("formatted", F.array_join(F.zip_with("heads", "bodies", lambda h, b: F.concat(h, b, F.lit(TAIL))), ""))
        .drop("heads", "bodies", "sizes")
    )


def read_back(c: Column) -> Column:
    """Turns (role, text) that a formatted conversation holds."""
    pieces = F.filter(F.split(c, TAIL), lambda p: p != "")
    return F.transform(
        pieces,
        lambda p: F.struct(
            unescape(F.substring_index(F.substr(p, F.lit(len(HEAD) + 1)), COLON, 1), ESCAPES).alias("role"),
            unescape(F.substr(p, F.instr(p, COLON) + len(COLON))).alias("text"),
        ),
    )


def linear_trees(conversations: DataFrame) -> DataFrame:
    """Conversations by turn as reply trees: each row answers the one before it. Rows of one turn come
    in the order of role and text, rows without a turn last; rows without a conv_id are one conversation."""
    order = W.partitionBy("conv_id").orderBy(F.col("turn").asc_nulls_last(), F.coalesce("role", F.lit("")), F.coalesce("text", F.lit("")))
    return (
        conversations.select(F.col("conv_id").cast("long").alias("conv_id"), "turn", "role", "text")
        .withColumn("id", F.row_number().over(order).cast("long"))
        .select(F.coalesce(F.col("conv_id").cast("string"), F.lit("")).alias("tree"), "conv_id", "id", F.when(F.col("id") > 1, F.col("id") - 1).alias("parent"), "role", "text", F.lit(1).alias("score"))
    )


def chat_digests(conversations: DataFrame) -> DataFrame:
    common.shared_dir(conversations.sparkSession)
    trees = linear_trees(conversations).checkpoint()
    out = formatted(ranked(reply_paths(trees), trees))
    back = out.select(
        F.when(F.col("tree") != "", F.col("tree").cast("long")).alias("conv_id"),
        "formatted",
        read_back(F.col("formatted")).alias("read"),
        F.array_join(F.transform("loss", lambda s: unescape(F.substring(F.col("formatted"), s["start"] + 1, s["end"] - s["start"]))), "").alias("learned"),
    )
    return back.select(
        "conv_id",
        F.size("read").cast("long").alias("n_turns"),
        F.sha2(F.array_join(F.transform("read", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), ""), 256).alias("turns_sha256"),
        F.length("learned").cast("long").alias("loss_chars"),
        F.sha2("learned", 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )


#: A conversation whose texts hold the template's own control strings; the query adds it.
PROBE = "\\### Assistant: </turn> ok"


def op10_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    probe = spark.range(2).select(
        F.lit(-7).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(PROBE).alias("text")
    )
    return chat_digests(common.table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(probe))


def _sql_escape(expr: str, pairs) -> str:
    for plain, coded in pairs:
        expr = f"replace({expr}, '{plain}', '{coded}')"
    return expr


OP10_SQL = f"""
with rows_ as (
  select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
  union all select -7, 0, 'user', '{PROBE}' union all select -7, 1, 'assistant', '{PROBE}')
select conv_id, count(*) as n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn nulls last, role, text)) as turns_sha256,
  cast(coalesce(sum(case when role = 'assistant' then length(text) end), 0) as bigint) as loss_chars,
  sha256(coalesce(string_agg(case when role = 'assistant' then text end, '' order by turn nulls last, role, text), '')) as loss_sha256,
  cast(sum({len(HEAD) + len(COLON) + len(TAIL)} + length({_sql_escape("role", ESCAPES)}) + length({_sql_escape("text", TEXT_ESCAPES)})) as bigint) as formatted_chars
from rows_ group by conv_id
"""
