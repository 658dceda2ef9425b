"""Personal data: high-recall generators, boosted trees over format and context, calibrated
thresholds; DataFrame operations only.

Base kinds (email, ip, card, phone) come from fixed patterns with validators and always stay.
Broader generators propose further, overlapping spans. Each proposal is a row of bucketed features;
the counts of feature rows over all documents are a table of bounded size (at most the product of
the buckets) and all that boosting needs, so the model is fitted on every proposal of the corpus.

There are no labels of personal data. A proposal is a positive if a validated base span overlaps it,
or if it meets its generator's target in TARGET. No feature says either of that: what makes a base
span one (a plus sign, the base patterns) is hidden, so that a phone number without its prefix looks
like one with it, and targets that join several facts are features only in part. Negatives are all
other proposals, and for every positive two damaged twins: one glued to letters, one whose check
fails. Twins only train.

A proposal's score is calibrated for its generator by monotone regression on documents that fitting
left out (on all, where those hold no positive of the kind). Selected are scores from halfway between
the least one with a probability of at least PRECISION and the next one below. Trees become nested conditions inside the query.

Edge cases: null text counts as empty; null ids are carried as they are; repeated rows give repeated
results; texts of any length are scanned whole; an empty table, or one without proposals, adds
nothing; other columns are ignored, whatever their names.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.llm import common, spans

DIGITS = "regexp_replace(s.text, '[^0-9]', '')"
#: Sum of Luhn's digits of s.text is a multiple of ten.
LUHN = (
    f"aggregate(zip_with(split(reverse({DIGITS}), ''), sequence(1, greatest(1, length({DIGITS}))), (d, i) -> "
    "if(coalesce(d, '') = '', 0, if(i % 2 = 1, int(d), if(int(d) > 4, 2 * int(d) - 9, 2 * int(d))))), 0, (a, x) -> a + coalesce(x, 0)) % 10 = 0"
)
#: Fixed values of the contract: pattern (quantifiers possessive where the match is the same), validator, cheap test.
BASE = {
    "email": (r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", "true", "contains(text, '@')"),
    "ip": (r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}", "forall(split(s.text, '[.]'), p -> if(length(ltrim('0', p)) <= 3, int(concat('0', ltrim('0', p))) <= 255, false))", "contains(text, '.')"),
    "card": (r"[0-9](?:[\x20-]?[0-9]){15,}+", f"length({DIGITS}) between 16 and 19 and {LUHN}", "true"),
    "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", f"length({DIGITS}) between 8 and 15", "contains(text, '+')"),
}
#: Generators of further proposals.
WIDE = {
    "mail_like": (r"(?<![^\x00-\x20@])[^\x00-\x20@]{1,64}+@[^\x00-\x20@]{1,64}", "contains(text, '@')"),
    "local_phone": (r"(?<![0-9])\(?[0-9]{3}\)?[-.\x20][0-9]{3}[-.\x20][0-9]{4}(?![0-9])", "true"),
    "id_number": (r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])", "contains(text, '-')"),
    "digit_run": (r"(?<![0-9])[0-9](?:[\x20.-]?[0-9]){8,}+", "true"),
    "bank_account": (r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:[A-Z0-9]{1,3}|\x20[0-9]{1,3})?(?![A-Za-z0-9])", "true"),
}
#: The more specific of two generators' proposals with the same start comes first.
PREFERENCE = ("bank_account", "id_number", "local_phone", "mail_like", "digit_run")
_WORDS = {
    "phone": "tel|tels|telephone|telefon|tel[eé]fono|t[eé]l[eé]phone|t[eé]l|phone|mobile|mobil|m[oó]vil|handy|cell|fax|call|text|sms|whatsapp|number|nummer|n[uú]mero|num[eé]ro|appel|appelez|llame",
    "number": "ssn|iban|account|acct|konto|kontonummer|cuenta|compte|passport|pass|ausweis|id|dni|nif|card|karte|tarjeta|carte|social security",
}
_NEAR = "lower(substring(text, greatest(1, s.start - 23), least(24, s.start)))"
_ALONE = "not right(substring(text, 1, s.start), 1) rlike '[A-Za-z0-9]' and not substring(text, s.end + 1, 1) rlike '[A-Za-z0-9]'"


def _context(*kinds: str) -> str:
    """SQL: one of the words stands shortly before the proposal."""
    return f"{_NEAR} rlike {spans.quoted('(?<![a-zà-ÿ])(?:' + '|'.join(_WORDS[k] for k in kinds) + ')(?![a-zà-ÿ])')}"


def _mod97(t: str) -> str:
    """SQL: the check digits of an account number are right."""
    plain = f"replace({t}, ' ', '')"
    step = "(a * if(c between '0' and '9', 10, 100) + if(c between '0' and '9', int(c), ascii(c) - 55)) % 97"
    return f"(length({plain}) between 15 and 34 and aggregate(filter(split(concat(substring({plain}, 5), left({plain}, 4)), ''), c -> c <> ''), 0, (a, c) -> {step}) = 1)"


_SHORTER = "regexp_replace(s.text, ' [A-Z0-9]{1,4}$', '')"
#: Each generator's own target besides an overlapping base span.
TARGET = {
    "mail_like": r"s.text rlike '^[\\p{L}0-9._%+-]+@[\\p{L}0-9-]+([.][\\p{L}0-9-]+)*[.]\\p{L}{2,24}[.,;:!?)]*$'",
    "local_phone": f"not s.text rlike '^[(]?000' and {_ALONE} and (s.text rlike '^[(][0-9]{{3}}[)]|^[0-9]{{3}}([-.])[0-9]{{3}}\\\\1' or {_context('phone')})",
    "id_number": f"{_ALONE} and not s.text rlike '^(000|666|9)|-00-|-0000$'",
    "digit_run": f"{_ALONE} and (length({DIGITS}) between 9 and 15 and {_context('phone', 'number')} or length({DIGITS}) between 13 and 15 and {LUHN})",
    # an upper-case word after the number may have been taken with it
    "bank_account": f"{_ALONE} and ({_mod97('s.text')} or {_mod97(_SHORTER)})",
}
#: What can be checked of a proposal by itself: check digits, ranges of numbers.
CHECK = {
    "mail_like": "s.text rlike '[.]'",
    "local_phone": "s.text rlike '^[(]?[2-9][0-9]{2}[^0-9]+[2-9]'",
    "id_number": "not s.text rlike '^(000|666|9)|-00-|-0000$'",
    "digit_run": f"length({DIGITS}) between 13 and 19 and {LUHN}",
    "bank_account": f"{_mod97('s.text')} or {_mod97(_SHORTER)}",
}


def _by_kind(of: dict[str, str]) -> str:
    return f"coalesce(case s.kind {' '.join(f'when {spans.quoted(k)} then ({e})' for k, e in of.items())} end, false)"


def _beside(c: str) -> str:
    """0 no character, 1 blank, 2 letter or digit, 3 another."""
    return f"case when {c} = '' then 0 when {c} rlike '[\\\\x00-\\\\x20]' then 1 when {c} rlike '[A-Za-z0-9]' then 2 else 3 end"


#: Bucketed features of a proposal s in text; each value is a small integer.
FEATURES = {
    "digits": f"case when length({DIGITS}) < 7 then 0 when length({DIGITS}) < 10 then 1 when length({DIGITS}) = 10 then 2 when length({DIGITS}) < 13 then 3 when length({DIGITS}) < 20 then 4 else 5 end",
    "marks": "least(3, length(regexp_replace(s.text, '[^ ().-]', '')))",
    "before": _beside("substring(text, s.start, if(s.start = 0, 0, 1))"),
    "after": _beside("substring(text, s.end + 1, 1)"),
    "checked": f"int({_by_kind(CHECK)})",
    "dots": "least(2, length(regexp_replace(substring_index(s.text, '@', -1), '[^.]', '')))",
    "tail": "least(4, length(regexp_extract(s.text, '([\\\\p{L}]*)[.,;:!?)]*$', 1)) div 2)",
    "size": "least(4, (s.end - s.start) div 6)",
    "named": f"int({_context('phone', 'number')})",
}
GLUED, UNCHECKED = {"before": 2, "after": 2}, {"checked": 0, "dots": 0, "tail": 0}
#: Rounds of boosting, its rate, and the least precision that selects a proposal.
ROUNDS, RATE, PRECISION = 24, 0.3, 0.98


PROPOSALS = "array<struct<kind:string,start:int,end:int,known:boolean,target:boolean,x:array<int>>>"


def found(docs: DataFrame, *more: str) -> DataFrame:
    """doc_id, the columns of `more`, the base spans by kind, and proposals: (kind, start, end, known,
    target, x), x the features in order."""
    out = common.doc_text(docs, *more)
    for kind, (pattern, valid, test) in BASE.items():
        out = out.withColumn("s_", spans.matches("text", pattern, 0, test)).withColumn(kind, F.expr(f"filter(s_, s -> {valid})")).drop("s_")
    parts = [F.transform(spans.matches("text", pattern, 0, test), _named(kind)) for kind, (pattern, test) in WIDE.items()]
    base = f"concat({', '.join(BASE)})"
    row = f"struct(s.kind, s.start, s.end, exists({base}, b -> b.start < s.end and s.start < b.end) as known, {_by_kind(TARGET)} as target, array({', '.join(f'int({e})' for e in FEATURES.values())}) as x)"
    out = out.withColumn("wide", F.concat(*parts)).withColumn("proposals", F.expr(f"if(size(wide) = 0, cast(array() as {PROPOSALS}), transform(wide, s -> {row}))"))
    return out.select("doc_id", *more, *BASE, "proposals")


def _named(kind: str):
    return lambda s: F.struct(F.lit(kind).alias("kind"), s["start"].alias("start"), s["end"].alias("end"), s["text"].alias("text"))


@dataclass
class Trees:
    """Sum of trees of depth two over the generator and FEATURES, and by kind the steps of its
    calibration: (score from which it holds, probability), and the score that is enough."""

    bias: float = 0.0
    trees: list = field(default_factory=list)
    steps: dict[str, list[tuple[float, float]]] = field(default_factory=dict)
    thresholds: dict[str, float] = field(default_factory=dict)

    def score(self, x: np.ndarray) -> np.ndarray:
        out = np.full(len(x), self.bias)
        for (f, v), *leaves in self.trees:
            side = x[:, f] <= v
            for at, ((g, w), low, high) in ((side, leaves[0]), (~side, leaves[1])):
                out[at] += np.where(x[at, g] <= w, low, high)
        return out

    def sql(self, kinds: list[str]) -> str:
        """The score of a proposal s, in SQL."""
        kind = f"array_position(array({', '.join(map(spans.quoted, kinds))}), s.kind) - 1"
        value = lambda f: f"s.x[{f - 1}]" if f else f"({kind})"
        inner = lambda leaf: f"if({value(leaf[0][0])} <= {leaf[0][1]}, {leaf[1]!r}D, {leaf[2]!r}D)"
        return " + ".join([f"{self.bias!r}D", *[f"if({value(f)} <= {v}, {inner(a)}, {inner(b)})" for (f, v), a, b in self.trees]])


def boosted(x: np.ndarray, y: np.ndarray, n: np.ndarray, rounds: int = ROUNDS, rate: float = RATE) -> Trees:
    """Logistic boosting. x: rows of small integers; y: positives, n: all, of each row's count."""
    model = Trees(bias=float(np.log((y.sum() + 1) / (n.sum() - y.sum() + 1))))
    cuts = [(f, int(v)) for f in range(x.shape[1]) for v in np.unique(x[:, f])[:-1]]
    if not cuts:
        return model
    score = model.score(x)

    def split(rows: np.ndarray, g: np.ndarray, h: np.ndarray):
        """Best cut of the rows by the gain of Newton steps."""
        best = None
        for f, v in cuts:
            low = rows & (x[:, f] <= v)
            high = rows & ~low
            gain = sum(g[s].sum() ** 2 / (h[s].sum() + 1) for s in (low, high))
            if best is None or gain > best[0] + 1e-12:
                best = (gain, (f, v), low, high)
        return best[1:]

    for _ in range(rounds):
        p = 1 / (1 + np.exp(-score))
        g, h = y - n * p, n * p * (1 - p)
        root, *sides = split(np.ones(len(x), bool), g, h)
        tree = [root]
        for rows in sides:
            cut, low, high = split(rows, g, h)
            tree.append((cut, *[float(rate * g[s].sum() / (h[s].sum() + 1)) for s in (low, high)]))
        model.trees.append(tuple(tree))
        score = model.score(x)
    return model


def counted(proposals: DataFrame) -> np.ndarray:
    """Rows of held out, kind, features, positives, all: one for each set of features."""
    kinds = f"array({', '.join(map(spans.quoted, WIDE))})"
    rows = (
        proposals.where("size(proposals) > 0")
        .select(common.held_out_column().alias("held"), F.explode("proposals").alias("s"))
        .select(F.coalesce("held", F.lit(False)).alias("held"), F.expr(f"int(array_position({kinds}, s.kind) - 1)").alias("kind"), F.col("s.x").alias("x"), F.expr("int(s.known or s.target)").alias("positive"))
        .groupBy("held", "kind", "x")
        .agg(F.sum("positive").alias("y"), F.count("*").alias("n"))
        .collect()
    )
    return np.array(sorted((int(r["held"]), r["kind"], *r["x"], r["y"], r["n"]) for r in rows), float).reshape(-1, len(FEATURES) + 4)


def twins(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Damaged copies of the positives, and how many of each: negatives."""
    names, parts = ["kind", *FEATURES], []
    for damage in (GLUED, UNCHECKED):
        own = x[y > 0].copy()
        for name, v in damage.items():
            own[:, names.index(name)] = v
        changed = (own != x[y > 0]).any(1)
        parts.append((own[changed], y[y > 0][changed]))
    return np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])


def calibrated(score: np.ndarray, y: np.ndarray, n: np.ndarray) -> list[tuple[float, float]]:
    """Steps (least score, probability) of the monotone regression of y / n on the score, by pooling."""
    steps: list[list[float]] = []
    for t in np.unique(score):
        at = score == t
        steps.append([float(t), float(y[at].sum()), float(n[at].sum())])
        while len(steps) > 1 and steps[-2][1] * steps[-1][2] >= steps[-1][1] * steps[-2][2]:
            last = steps.pop()
            steps[-1][1] += last[1]
            steps[-1][2] += last[2]
    return [(t, p / k) for t, p, k in steps]


def fit(proposals: DataFrame, precision: float = PRECISION) -> Trees:
    """Trees from the proposals of all documents; those of the held-out fold only calibrate."""
    table = counted(proposals)
    if not len(table):
        return Trees()
    held, x, y, n = table[:, 0] == 1, table[:, 1:-2], table[:, -2], table[:, -1]
    if held.all() or not y[~held].sum():
        held[:] = False  # too few rows to leave some out
    damaged, k = twins(x[~held], y[~held])
    model = boosted(np.concatenate([x[~held], damaged]), np.concatenate([y[~held], np.zeros(len(k))]), np.concatenate([n[~held], k]))
    score = model.score(x)
    for i, kind in enumerate(WIDE):
        own = x[:, 0] == i
        judge = own & held if y[own & held].sum() else own
        if judge.any():
            model.steps[kind] = calibrated(score[judge], y[judge], n[judge])
            enough = [t for t, p in model.steps[kind] if p >= precision]
            if enough:
                # halfway to the best score below: nothing was seen between
                below = score[judge][score[judge] < min(enough)]
                model.thresholds[kind] = float((min(enough) + below.max()) / 2) if len(below) else min(enough)
    return model


def selected(proposals: DataFrame, model: Trees) -> DataFrame:
    """proposals with `added`: those above their kind's threshold that no base span overlaps already, the
    first of overlapping ones."""
    if not model.thresholds:
        return proposals.withColumn("added", F.expr("cast(array() as array<struct<kind:string,start:int,end:int>>)"))
    least = f"case s.kind {' '.join(f'when {spans.quoted(k)} then {t - 1e-9!r}D' for k, t in model.thresholds.items())} end"
    rank = f"array_position(array({', '.join(map(spans.quoted, PREFERENCE))}), s.kind)"
    chosen = f"array_sort(transform(filter(proposals, s -> not s.known and {model.sql(list(WIDE))} >= {least}), s -> struct(s.start, {rank} as rank, s.end, s.kind)))"
    apart = (
        f"aggregate({chosen}, named_struct('at', 0, 'out', cast(array() as array<struct<kind:string,start:int,end:int>>)), "
        "(a, s) -> if(s.start >= a.at, named_struct('at', s.end, 'out', concat(a.out, array(struct(s.kind, s.start, s.end)))), a), a -> a.out)"
    )
    return proposals.withColumn("added", F.expr(f"if(size(proposals) = 0, array(), {apart})"))


def detect(docs: DataFrame) -> DataFrame:
    """doc_id, the base spans by kind, and added (kind, start, end). Proposals are found once and kept as a table."""
    proposals = common.written(found(docs), "pii-proposals")
    return selected(proposals, fit(proposals)).drop("proposals")


def redacted_column(text: str = "text") -> Column:
    """text with each span as its kind in brackets; overlapping spans become one."""
    base = [F.transform(k, _place(k)) for k in BASE]
    every = F.array_sort(F.concat(*base, F.transform("added", lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind")))))
    walk = F.aggregate(
        every,
        F.struct(F.lit(0).alias("at"), F.lit("").alias("out")),
        lambda a, s: F.struct(
            F.greatest(a["at"], s["end"]).alias("at"),
            F.when(s["start"] < a["at"], a["out"]).otherwise(F.concat(a["out"], F.substring(F.col(text), a["at"] + 1, s["start"] - a["at"]), F.lit("["), F.upper(s["kind"]), F.lit("]"))).alias("out"),
        ),
        lambda a: F.concat(a["out"], F.substring(F.col(text), a["at"] + 1, F.length(F.col(text)))),
    )
    return F.when(F.size(every) == 0, F.col(text)).otherwise(walk)


def _place(kind: str):
    return lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), F.lit(kind).alias("kind"))


def redact(docs: DataFrame) -> DataFrame:
    """docs, all columns, with spans in text replaced and n_chars, if there is one, counted anew; null text stays null."""
    whole = docs.select(F.col("doc_id"), F.col("text"), F.struct(*[docs[c] for c in docs.columns]).alias("row_"))
    proposals = common.written(found(whole, "row_"), "pii-proposals")
    out = selected(proposals, fit(proposals)).withColumn("whole_", F.col("row_.text").cast("string")).withColumn("clean_", redacted_column("whole_"))
    new = {"text": F.col("clean_"), "n_chars": F.coalesce(F.length("clean_"), F.lit(0)).cast("long")}
    return out.select(*[new.get(c, F.col("row_")[c]).alias(c) for c in docs.columns])


def op8_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = detect(common.table(spark, sf_dir, "documents"))
    for k in WIDE:
        out = out.withColumn(k, F.filter("added", _of(k)))
    return out.select(
        "doc_id", *[F.size(k).cast("long").alias(f"n_{k}") for k in BASE], F.sha2(spans.listed(list(BASE), by_start=False), 256).alias("base_sha256"), spans.listed([*BASE, *WIDE], by_start=False).alias("spans")
    )


def _of(kind: str):
    return lambda s: s["kind"] == kind
