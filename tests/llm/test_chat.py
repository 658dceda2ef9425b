import hashlib

import duckdb
from pyspark.sql import functions as F

from privcube.llm import chat


def test_reply_trees(spark):
    rows = [("a", 1, None, "system", "s", 0), ("a", 2, 1, "user", "u", 1), ("a", 3, 2, "assistant", "x", 1), ("a", 4, 2, "assistant", "y", 5), ("a", 5, 4, "user", "z: ### \\b", 0), ("a", 6, 99, None, None, 0), ("b", 1, 2, "user", "loop", 1), ("b", 2, 1, "user", "loop", 1)]
    rows += [("c", i, i - 1 if i else None, "user", str(i), 1) for i in range(37)]
    m = spark.createDataFrame(rows, "tree string, id long, parent long, role string, text string, score long")
    paths = {(r.tree, r.leaf): r.path for r in chat.reply_paths(m).collect()}
    assert paths == {("a", 3): [1, 2, 3], ("a", 5): [1, 2, 4, 5], ("a", 6): [6], ("c", 36): list(range(37))}
    best = chat.formatted(chat.ranked(chat.reply_paths(m), m, best=1))
    got = {r.tree: r for r in best.collect()}
    assert got["a"].leaf == 5 and set(got) == {"a", "c"}
    back = best.select("tree", chat.read_back(F.col("formatted")).alias("r")).where("tree = 'a'").first().r
    assert [(t.role, t.text) for t in back] == [("system", "s"), ("user", "u"), ("assistant", "y"), ("user", "z: ### \\b")]
    s = got["a"].loss[0]
    assert got["a"].formatted[s.start : s.end] == "y"


def test_digests(spark):
    rows = [(1, 0, "user", "a\\### b", 9), (1, 1, "assistant", None, 9), (1, 1, "assistant", None, 9), (2, 0, "us: er", "</turn>\n</turn>", 9), (None, 0, "assistant", "é</turn", 9), (3, 2, None, "x" * 200_000, 9)]
    c = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, tree int")
    got = {r.conv_id: r for r in chat.chat_digests(c).collect()}
    assert set(got) == {1, 2, 3, None}
    for conv in got:
        turns = sorted(((t, r or "", x or "") for i, t, r, x, _ in rows if i == conv))
        assert got[conv].n_turns == len(turns)
        assert got[conv].turns_sha256 == hashlib.sha256("".join(f"{r}\n{x}\n" for _, r, x in turns).encode()).hexdigest()
        learned = "".join(x for _, r, x in turns if r == "assistant")
        assert (got[conv].loss_chars, got[conv].loss_sha256) == (len(learned), hashlib.sha256(learned.encode()).hexdigest())
    assert chat.chat_digests(c.limit(0)).count() == 0


def test_sql(spark, sf):
    got = chat.op10_chat_formatting(spark, sf).toPandas()
    conversations = duckdb.read_parquet(f"{sf}/conversations.parquet")  # noqa: F841
    want = duckdb.sql(chat.OP10_SQL).df()
    for x in (got, want):
        x.sort_values("conv_id", inplace=True)
    assert got.values.tolist() == want[list(got.columns)].values.tolist()


def test_null_turns_come_last(spark):
    rows = [(1, None, "user", "last"), (1, 5, "assistant", "second"), (1, 0, None, "first"), (1, None, "user", "later")]
    got = chat.chat_digests(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").selectExpr("*", "1 as tree", "2 as id", "3 as score")).first()
    assert got.n_turns == 4 and got.turns_sha256 == hashlib.sha256(b"\nfirst\nassistant\nsecond\nuser\nlast\nuser\nlater\n").hexdigest()


def test_branches_rank_by_score(spark):
    """Branching trees: paths against a walk in Python, ranked by score, equal scores by the leaf."""
    import random

    r, rows = random.Random(2), []
    for tree in ("p", "q", "r"):
        rows += [(tree, i, r.randrange(1, i) if i > 1 else None, r.choice(("user", "assistant")), f"t{i}", r.randrange(3)) for i in range(1, 40)]
    m = spark.createDataFrame(rows, "tree string, id long, parent long, role string, text string, score long")
    by = {(t, i): (p, s) for t, i, p, _, _, s in rows}
    want = {}
    for t, i in by:
        if not any((t, i) == (u, p) for (u, _), (p, _) in by.items()):
            path, at = [], i
            while at is not None:
                path.append(at)
                at = by[t, at][0]
            want[t, i] = (path[::-1], sum(by[t, k][1] for k in path))
    got = chat.ranked(chat.reply_paths(m), m, best=3).collect()
    for tree in ("p", "q", "r"):
        order = sorted((leaf for t, leaf in want if t == tree), key=lambda k: (-want[tree, k][1], k))[:3]
        assert [x.leaf for x in sorted((x for x in got if x.tree == tree), key=lambda x: x.branch)] == order
    assert all([t.text for t in x.turns] == [f"t{i}" for i in want[x.tree, x.leaf][0]] for x in got)
