"""Token counts and BPE against the tokenizers library, which is the brute force here."""

import hashlib
import random

from netquantiles import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from netquantiles.llm import bpe
from netquantiles.llm.token_ops import bpe_encode_decode, longest_prefix, piece_prefix_counts, prefix_token_counts, tokens_of_prefix
from tests.conftest import SMALL

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
LIBRARY = Tokenizer.from_file(PATH)
MODEL = bpe.load(open(PATH, encoding="utf-8").read())
ODD = [
    None, "", " ", "   ", "a  b   c", "don't we'll", "tabs\t\tand\n\n\nlines ", "wide\u3000\u2003\u2003 gap\u00a0\u00a0", "<|endoftext|>", "x<|endoftext|>y <|endo", "日本語のテキスト", "😀😀 é", "123 456",
    "aaaaaaaaaaaaaaaaaaaaaaaaa", "=" * 70, "\x1c\x85\xa0  x", " lead", "trail ", "\r\n\r\n", "ß" * 9, "𐐀𐐁 ᲊ\U00010D4A", "a" * 3000 + " " * 40 + "b" * 10,
]


def ids(text):
    return LIBRARY.encode(text, add_special_tokens=False).ids


def encode(text):
    return [i for piece in MODEL.encode_pieces(MODEL.pieces(text)) for i in piece]


@pytest.mark.parametrize("text", [t for t in ODD if t])
def test_encoding_odd_texts(text):
    assert encode(text) == ids(text)
    assert MODEL.decode(encode(text)).decode() == LIBRARY.decode(ids(text), skip_special_tokens=False)


@settings(max_examples=300, deadline=None)
@given(st.text(alphabet=st.sampled_from(list("ab tTheing's\n\t.,1é日😀\xa0")), max_size=40))
def test_encoding_random_texts(text):
    assert encode(text) == ids(text)


def test_every_code_point_splits_as_in_the_library():
    """Each code point after a letter, a digit and a mark; in lines, so that one call checks many."""
    for start in range(0, 0x110000, 0x4000):
        chars = [chr(c) for c in range(start, start + 0x4000) if not 0xD800 <= c < 0xE000]
        text = "\n".join(lead + c for c in chars for lead in "a1!")
        want = [text[i:j] for _, (i, j) in LIBRARY.pre_tokenizer.pre_tokenize_str(text)]
        assert MODEL.pieces(text) == want, hex(start)


@settings(max_examples=200, deadline=None)
@given(st.text(alphabet=st.sampled_from(list("abehintst o's \n=é日")), min_size=1, max_size=30))
def test_prefix_recurrence_is_exact_inside_pieces(text):
    for piece in MODEL.pieces(text):
        raw = piece.encode()
        counts = MODEL.prefix_counts(raw)
        for n in range(1, len(piece) + 1):
            part = piece[:n]
            assert counts[len(part.encode())] == sum(map(len, MODEL.encode_pieces([part])))


def test_counts_and_stored_prefixes(spark):
    texts = [t for t in ODD if t is None or len(t) < 200]
    df = spark.createDataFrame([(i, t, "clash") for i, t in enumerate(texts)], "doc_id bigint, text string, n_tokens string")
    rows = {r["doc_id"]: r for r in prefix_token_counts(df, store=True, budget=5).collect()}
    for i, text in enumerate(texts):
        text, row = text or "", rows[i]
        assert row["n_tokens"] == len(ids(text)) and row["n_bytes"] == len(text.encode())
        want = [len(ids(text[:n])) for n in range(len(text) + 1)]
        assert row["prefix_counts"] == want, text
        assert row["fit_chars"] == max(n for n, c in enumerate(want) if c <= 5)


def test_prefixes_around_special_strings():
    rnd = random.Random(7)
    parts = ["<|endoftext|>", " ", "  ", "\n", "a", " word", "!", "!!", "'", "'s", "<", "<|", "|>", "é", "\u3000", "12"]
    for _ in range(4000):
        text = "".join(rnd.choices(parts, [4] + [1] * 15, k=rnd.randint(1, 7)))
        got = piece_prefix_counts(MODEL, MODEL.pieces(text), {}).tolist()
        assert got == [len(ids(text[:n])) for n in range(len(text) + 1)], repr(text)


def test_prefixes_of_a_very_long_piece():
    text = "a" * 70_000 + " end  of it"
    got = piece_prefix_counts(MODEL, MODEL.pieces(text), {})
    assert [int(got[n]) for n in (0, 1, 500, 70_000, 70_003, len(text))] == [len(ids(text[:n])) for n in (0, 1, 500, 70_000, 70_003, len(text))]


def test_counts_of_null_ids_repeated_rows_and_an_empty_table(spark):
    df = spark.createDataFrame([(None, "no id"), (3, "same id"), (3, "same id"), (4, None)], "doc_id bigint, text string").withColumn("prefix_counts", F.lit("clash"))
    for store in (False, True):
        got = prefix_token_counts(df, store=store).collect()
        assert sorted((str(r["doc_id"]), r["n_tokens"]) for r in got) == sorted((str(i), len(ids(t or ""))) for i, t in [(None, "no id"), (3, "same id"), (3, "same id"), (4, None)])
        assert prefix_token_counts(df.limit(0), store=store).count() == 0


def test_budget_questions_are_lookups(spark):
    df = spark.createDataFrame([(1, "the quick brown fox  jumps")], "doc_id bigint, text string")
    counted = prefix_token_counts(df, store=True)
    row = counted.select(tokens_of_prefix(counted["prefix_counts"], 9).alias("t"), longest_prefix(counted["prefix_counts"], 3).alias("p")).first()
    assert row["t"] == len(ids("the quick")) and row["p"] == max(n for n in range(27) if len(ids("the quick brown fox  jumps"[:n])) <= 3)


def test_whole_table_matches_the_library(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text")
    texts = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    counts = {r["doc_id"]: r for r in prefix_token_counts(docs).collect()}
    digests = {r["doc_id"]: r for r in bpe_encode_decode(docs, digest=True).collect()}
    for i, text in texts.items():
        want = ids(text)
        assert counts[i]["n_tokens"] == digests[i]["n_tokens"] == len(want)
        assert digests[i]["ids_sha256"] == hashlib.sha256(",".join(map(str, want)).encode()).hexdigest()
        assert digests[i]["decoded_sha256"] == hashlib.sha256(LIBRARY.decode(want, skip_special_tokens=False).encode()).hexdigest()
        if len(want) > 1024:
            n = counts[i]["fit_chars"]
            assert len(ids(text[:n])) <= 1024 < len(ids(text[: n + 40]))


def test_round_trip_and_odd_rows(spark):
    rows = [(i, t) for i, t in enumerate(ODD)] + [(None, "no id"), (3, "same id"), (3, "same id")]
    random.Random(1).shuffle(rows)
    df = spark.createDataFrame(rows, "doc_id bigint, text string").withColumn("ids", F.lit("clash"))
    got = bpe_encode_decode(df).collect()
    assert len(got) == len(rows)
    assert sorted(r["decoded"] for r in got) == sorted(t or "" for _, t in rows)
    assert bpe_encode_decode(df.limit(0)).count() == 0
