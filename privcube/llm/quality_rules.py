"""Quality rules: base counts, and divergence of a document from the languages of the corpus.

Over all documents, each language gets a reference: how its characters spread over classes and how
its words spread over the common ones (at least COMMON of some language's words) and all others. A
document's two histograms are compared with every reference by Jensen-Shannon distance, and the
nearest counts, as a document's own label may be wrong. A histogram of fewer than MIN_CHARS
characters or MIN_WORDS words is not judged. A language with few words is no reference. Verdict:
kept if both judged distances are within their limits.

Words are runs of characters other than space and U+0009 to U+000D. Repeated five-word windows are
compared by 64-bit mixes of exact word numbers.

Edge cases: null or empty text has no words and fails the base; a null language is a language of
its own; repeated rows give repeated results and count each time; an empty table gives no rows;
other columns are ignored.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from privcube.llm import common

#: Fixed values of the contract.
SYMBOLS = "#*$%&|<>"
GRAM, LEAST_WORDS, REPEAT_PERCENT = 5, 10, 20
#: Character classes in order: as ranges of code points; the last takes the rest.
CLASSES = {
    "lower": "a-z", "upper": "A-Z", "digit": "0-9", "space": r"\x20\x09-\x0D", "stop": r"\x21\x22\x27-\x29\x2C-\x2E\x3A\x3B\x3F",
    "mark": r"\x23-\x26\x2A\x2B\x2F\x3C-\x3E\x40\x5B-\x60\x7B-\x7E", "latin": r"\x{A0}-\x{24F}", "other": "",
}
SPACE = list(CLASSES).index("space")
#: Least share of a language's words that makes a word common; what a language needs to be a reference (words, share of all characters).
COMMON, REFERENCE_WORDS, REFERENCE_SHARE = 0.004, 2_000, 0.01
MIN_CHARS, MIN_WORDS = 100, 30
#: Largest distances of a kept document.
CLASS_LIMIT, WORD_LIMIT = 0.24, 0.37
FLUSH_WORDS = 300_000


def _class_table() -> np.ndarray:
    """Class by code point, read from CLASSES."""
    out = np.full(0x250, len(CLASSES) - 1, np.uint8)
    code = r"(?:\\x\{?([0-9A-F]+)\}?|([A-Za-z0-9]))"
    for i, spec in enumerate(list(CLASSES.values())[:-1]):
        for h, c, h2, c2 in re.findall(f"{code}(?:-{code})?", spec):
            first = int(h, 16) if h else ord(c)
            out[first : (int(h2, 16) if h2 else ord(c2) if c2 else first) + 1] = i
    return out


TABLE = _class_table()


def class_counts(texts: list[str]) -> np.ndarray:
    """texts by classes"""
    sizes = np.fromiter(map(len, texts), np.int64, len(texts))
    cp = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), "<u4")
    cls = np.full(len(cp), len(CLASSES) - 1, np.int64)
    low = cp < len(TABLE)
    cls[low] = TABLE[cp[low]]
    return np.bincount(np.repeat(np.arange(len(texts)), sizes) * len(CLASSES) + cls, minlength=len(texts) * len(CLASSES)).reshape(len(texts), -1)


def repeated_words(split: list[list[bytes]]) -> np.ndarray:
    """Words of each text inside windows of GRAM words that it holds twice or more."""
    n = np.fromiter(map(len, split), np.int64, len(split))
    seen: dict[bytes, int] = defaultdict(lambda: len(seen) + 1)
    ids = np.fromiter((seen[w] for ws in split for w in ws), np.uint64, int(n.sum()))
    out = np.zeros(len(split), np.int64)
    if len(ids) < GRAM:
        return out
    text = np.repeat(np.arange(len(split)), n)
    at = np.flatnonzero(text[: len(ids) - GRAM + 1] == text[GRAM - 1 :])
    h = text[at].astype(np.uint64)
    for k in range(GRAM):
        h = (h ^ (h >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93) + ids[at + k] * np.uint64(0x9E3779B97F4A7C15)
    order = np.argsort(h, kind="stable")
    same = np.zeros(len(h) + 1, bool)
    same[1:-1] = h[order][1:] == h[order][:-1]
    twice = at[order[same[1:] | same[:-1]]]
    covered = np.zeros(len(ids) + GRAM, np.int64)
    np.add.at(covered, twice, 1)
    np.add.at(covered, twice + GRAM, -1)
    return np.bincount(text, weights=np.cumsum(covered)[: len(ids)] > 0, minlength=len(split)).astype(np.int64)


@dataclass
class References:
    """Of each reference language: share of each class; share of each common word and of all others."""

    languages: list[str]
    classes: np.ndarray
    place: dict[bytes, int]
    words: np.ndarray

    def nearest(self, classes: np.ndarray, split: list[bytes]) -> tuple[float | None, float | None]:
        """Distances of a document's histograms from the nearest reference; None if not judged."""
        if not self.languages:
            return None, None
        by_class = float(distances(classes, self.classes).min()) if classes.sum() >= MIN_CHARS else None
        if len(split) < MIN_WORDS:
            return by_class, None
        look, rest = self.place.get, len(self.place)
        n = np.bincount([look(w, rest) for w in split], minlength=rest + 1)
        return by_class, float(distances(n, self.words).min())


def reference(docs: DataFrame) -> References:
    """References over all documents; a null language is ''."""
    text = common.doc_text(docs.select("doc_id", "text", F.coalesce(F.col("lang").cast("string"), F.lit("")).alias("lang_")), "lang_")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words: dict[str, Counter] = defaultdict(Counter)
        classes: dict[str, np.ndarray] = defaultdict(lambda: np.zeros(len(CLASSES), np.int64))

        def rows():
            out = [(lang, w, -1, n) for lang, c in words.items() for w, n in c.items()] + [(lang, b"", k, int(n)) for lang, c in classes.items() for k, n in enumerate(c)]
            words.clear()
            classes.clear()
            columns = list(zip(*out, strict=True)) or [()] * 4
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.string(), pa.binary(), pa.int32(), pa.int64()), strict=True)], ["lang", "word", "class", "n"])

        for batch in batches:
            for a, b in common.pieces(batch):
                texts, langs = common.strings(batch, "text", a, b), common.values(batch, "lang_", a, b)
                for lang, t, c in zip(langs, texts, class_counts(texts), strict=True):
                    words[lang].update(t.encode("utf-8", "surrogatepass").lower().split())
                    classes[lang] += c
                if sum(map(len, words.values())) > FLUSH_WORDS:
                    yield rows()
        yield rows()

    counts = common.written(common.map_arrow(text, run, "lang string, word binary, class int, n long").groupBy("lang", "word", "class").agg(F.sum("n").alias("n")), "word-counts")
    every = counts.where("class >= 0").agg(F.sum("n")).first()[0] or 0
    sizes = counts.where("class < 0").groupBy("lang").agg(F.sum("n").alias("total")).where(F.col("total") >= REFERENCE_WORDS)
    sizes = sizes.join(counts.where("class >= 0").groupBy("lang").agg(F.sum("n").alias("chars")), "lang").where(F.col("chars") >= REFERENCE_SHARE * every)
    total = {r.lang: r.total for r in sizes.collect()}
    if not total:
        return References([], np.zeros((0, len(CLASSES))), {}, np.zeros((0, 1)))
    own = counts.where(F.col("lang").isin(list(total)))
    word = own.where("class < 0").join(F.broadcast(sizes.select("lang", "total")), "lang")
    names = sorted(total)
    place = {w: i for i, w in enumerate(sorted({bytes(r.word) for r in word.where(F.col("n") >= COMMON * F.col("total")).select("word").collect()}))}
    words, classes = np.zeros((len(names), len(place) + 1)), np.zeros((len(names), len(CLASSES)))
    for r in word.where(F.col("word").isin([bytearray(w) for w in place])).collect() if place else []:
        words[names.index(r.lang), place[bytes(r.word)]] = r.n
    for r in own.where("class >= 0").collect():
        classes[names.index(r.lang), r["class"]] = r.n
    words[:, -1] = [total[k] for k in names] - words.sum(1)
    return References(names, classes / classes.sum(1, keepdims=True), place, words / words.sum(1, keepdims=True))


def distances(counts: np.ndarray, shares: np.ndarray) -> np.ndarray:
    """Jensen-Shannon distance, base 2, of a histogram from each row of shares."""
    p = np.broadcast_to(counts / counts.sum(), shares.shape)
    m = (p + shares) / 2
    with np.errstate(divide="ignore", invalid="ignore"):
        parts = [np.where(x > 0, x * np.log2(x / m), 0).sum(1) for x in (p, shares)]
    return np.sqrt(np.maximum(0, (parts[0] + parts[1]) / 2))


RESULT = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, class_distance double, word_distance double"


def measured(docs: DataFrame, references: References) -> DataFrame:
    """RESULT; a distance that is not judged is null."""
    shared = docs.sparkSession.sparkContext.broadcast(references)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ref = shared.value
        for batch in batches:
            for a, b in common.pieces(batch):
                texts = common.strings(batch, "text", a, b)
                raw = [t.encode("utf-8", "surrogatepass") for t in texts]
                split = [t.split() for t in raw]
                classes = class_counts(texts)
                lines = [[x for x in t.split("\n") if x.strip("\x20\x09\x0a\x0b\x0c\x0d")] for t in texts]
                near = [ref.nearest(c, t.lower().split()) for c, t in zip(classes, raw, strict=True)]
                columns = [
                    common.values(batch, "doc_id", a, b), list(map(len, split)), classes.sum(1) - classes[:, SPACE], [sum(map(t.count, SYMBOLS)) for t in texts],
                    [len(x) - len(set(x)) for x in lines], repeated_words(split),
                ]
                yield pa.RecordBatch.from_arrays([*[pa.array(c, pa.int64()) for c in columns], *[pa.array([x[i] for x in near], pa.float64()) for i in (0, 1)]], [x.split()[0] for x in RESULT.split(", ")])

    return common.map_arrow(common.doc_text(docs), run, RESULT)


def judged(docs: DataFrame) -> DataFrame:
    base = (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > REPEAT_PERCENT * F.col("n_words"))
    near = (F.coalesce("class_distance", F.lit(0.0)) <= CLASS_LIMIT) & (F.coalesce("word_distance", F.lit(0.0)) <= WORD_LIMIT)
    return measured(docs, reference(docs)).withColumn("base_failed", base).withColumn("kept", ~base & near)


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(common.table(spark, sf_dir, "documents")).drop("class_distance", "word_distance")


def _sql() -> str:
    lower = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    counted = [f"length(x) - length(regexp_replace(x, '[{spec}]', '', 'g'))" for spec in list(CLASSES.values())[:-1]]
    names = [f"c{i}" for i in range(len(counted))]
    listed = ", ".join(f"{e} as {n}" for e, n in zip(counted, names, strict=True))
    word = r"[^\x20\x09-\x0D]+"
    term = "case when p > 0 then p * log2(p / ((p + q) / 2)) else 0 end + case when q > 0 then q * log2(q / ((p + q) / 2)) else 0 end"
    return f"""
with t as (select doc_id, coalesce(text, '') as x, coalesce(lang, '') as lang, row_number() over () as rid from documents),
s as (select *, regexp_extract_all(x, '{word}') as ws from t),
w as (select rid, lang, unnest(ws) as w, unnest(range(1, len(ws) + 1)) as i from s),
g as (select rid, i, w, case when lead(w, {GRAM - 1}) over o is not null then concat_ws(' ', {", ".join(f"lead(w, {k}) over o" if k else "w" for k in range(GRAM))}) end as gram from w window o as (partition by rid order by i)),
twice as (select rid, i from (select rid, i, count(*) over (partition by rid, gram) as n from g where gram is not null) where n > 1),
repeats as (select rid, count(distinct i) as n_repeat_words from (select rid, unnest(range(i, i + {GRAM})) as i from twice) group by rid),
lines as (select rid, count(*) - count(distinct l) as n_dup_lines from (select rid, unnest(string_split(x, chr(10))) as l from t) where regexp_matches(l, '{word}') group by rid),
classes as (select rid, lang, length(x) as n, {listed} from t),
class as (select rid, lang, n, unnest([{", ".join(names)}, n - {" - ".join(names)}]) as c, unnest(range({len(CLASSES)})) as k from classes),
folded as (select rid, lang, {lower.format("w")} as w from w),
lw as (select lang, w, count(*) as n from folded group by all),
lt as (select lang, sum(n) as total from lw group by all having sum(n) >= {REFERENCE_WORDS}),
lc as (select lang, sum(n) as chars from classes group by all),
refs as (select lang, total from lt join lc using (lang) where chars >= {REFERENCE_SHARE} * (select sum(chars) from lc)),
vocab as (select distinct w from lw join refs using (lang) where n >= {COMMON} * total),
rw0 as (select refs.lang, vocab.w, coalesce(lw.n, 0) / total as q from refs cross join vocab left join lw on lw.lang = refs.lang and lw.w = vocab.w),
rw as (select * from rw0 union all select refs.lang, '', 1 - coalesce(sum(q), 0) from refs left join rw0 using (lang) group by all),
rc as (select lang, k, sum(c) / any_value(chars) as q from class join lc using (lang) join refs using (lang) group by lang, k),
dw0 as (select rid, coalesce(vocab.w, '') as w, count(*) as n from folded left join vocab using (w) group by all),
dw as (select rid, w, n / sum(n) over (partition by rid) as p, sum(n) over (partition by rid) as total from dw0),
word_near as (select rid, min(d) as d from (select rid, rw.lang, sqrt(greatest(0, (1 + sum({term} - q)) / 2)) as d from dw join rw using (w) where total >= {MIN_WORDS} group by all) group by rid),
class_near as (select rid, min(d) as d from (select rid, rc.lang, sqrt(greatest(0, sum({term}) / 2)) as d from (select rid, k, c / n as p from class where n >= {MIN_CHARS}) join rc using (k) group by all) group by rid),
base as (select s.rid, doc_id, len(ws) as n_words, coalesce(list_sum(list_transform(ws, lambda v: length(v))), 0) as word_chars, length(x) - length(regexp_replace(x, '[{SYMBOLS}]', '', 'g')) as n_symbols,
  coalesce(n_dup_lines, 0) as n_dup_lines, coalesce(n_repeat_words, 0) as n_repeat_words from s left join lines using (rid) left join repeats using (rid))
select doc_id, cast(n_words as bigint) as n_words, cast(word_chars as bigint) as word_chars, cast(n_symbols as bigint) as n_symbols, cast(n_dup_lines as bigint) as n_dup_lines, cast(n_repeat_words as bigint) as n_repeat_words,
  (n_words < {LEAST_WORDS} or 100 * n_repeat_words > {REPEAT_PERCENT} * n_words) as base_failed,
  not (n_words < {LEAST_WORDS} or 100 * n_repeat_words > {REPEAT_PERCENT} * n_words) and coalesce(class_near.d, 0) <= {CLASS_LIMIT} and coalesce(word_near.d, 0) <= {WORD_LIMIT} as kept
from base left join class_near using (rid) left join word_near using (rid)
"""


OP1_SQL = _sql()
