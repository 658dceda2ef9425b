import hashlib

import numpy as np
from privcube import _tokenizer_assets
import tiktoken
from hypothesis import given, settings
from hypothesis import strategies as st

from privcube.llm import bpe

PATH = bpe.vocabulary_path()
RANKS = bpe.load_ranks(PATH)
TOKENIZER = tiktoken.Encoding("reference", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=RANKS, special_tokens={})
MERGER, VOCABULARY = bpe.Merger(RANKS), bpe.Vocabulary(RANKS)


def ids(texts):
    return [np.frombuffer(x, "<u4").tolist() for x in bpe.encode_texts(texts, MERGER, bpe.class_table())]


ODD = ["", " ", "  ", "\n", "a\n", " a  b\n\n c ", "don't 'tis we'll ''s 's's I'd've x're 'rex ' re 'S", "a'", "'", "''", " 's", "\t's", "1'd2", "été  ñ 中文 12٣   x", "a" * 5000, "!?" * 700, " " * 3000 + "x", "\r\n\r\nz", "end  "]


def test_equals_library_on_odd_texts():
    assert ids(ODD) == [TOKENIZER.encode_ordinary(x) for x in ODD]


@settings(max_examples=300, deadline=None)
@given(st.lists(st.one_of(st.text(max_size=30), st.text(alphabet="a 'stmdrevl\n\t1!é", max_size=40)), min_size=1, max_size=5))
def test_equals_library(texts):
    got = ids(texts)
    assert got == [TOKENIZER.encode_ordinary(x) for x in texts]
    for x, y in zip(texts, got, strict=True):
        one = np.array(y, np.int64)
        assert VOCABULARY.text(one, VOCABULARY.ends(one)) == x.encode()


def test_long_merge_equals_short():
    piece = ("abcdeéthe" * 40).encode()
    assert bpe._merge_long(piece, RANKS) == TOKENIZER.encode_ordinary(piece.decode())


def test_query(spark):
    rows = [(1, "a b", 0), (2, None, 0), (3, "", 0), (1, "a b", 0), (4, "x" * 100_000, 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, ids int")
    got = sorted(map(tuple, bpe.digests(docs).collect()))
    want = []
    for i, text, _ in rows:
        t = TOKENIZER.encode_ordinary(text or "")
        want.append((i, len(t), hashlib.sha256(np.array(t, "<u4").tobytes()).hexdigest(), hashlib.sha256((text or "").encode()).hexdigest()))
    assert got == sorted(want)
    assert bpe.digests(docs.limit(0)).count() == 0
