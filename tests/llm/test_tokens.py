"""Encoding, counting and packing against the tokenizers library and by invariants."""

import zlib
from collections import defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer, models, pre_tokenizers

from walkprox.llm.packing import VectorPacker, binary_parts, pack_documents
from walkprox.llm.pretokens import PretokenEncoder, WordTable, vocabulary_path
from walkprox.llm.token_counts import count_tokens, lookup

PATH = vocabulary_path("byte_bpe_50k.json")
TOKENIZER = Tokenizer.from_file(PATH)
ENCODER = PretokenEncoder(PATH)
TIGHT = PretokenEncoder(PATH, chunk_chars=16, most_words=20)
PARTS = ["a", "b", "Zs", "é", "中", "'", "'s", "'re", "'ll", "''s", "’", "1", "٣", "²", " ", "  ", "\n", "\t ", "　", "​", "!", "#", "😀", "ſ", "<|endoftext|>", "don't", ""]
SCHEMA = "doc_id long, text string, start string, other int"
ROWS = [(3, "It's  a\n\ntest ", "x", 1), (1, None, "x", 1), (None, "no key", None, None), (2, "", "x", 1), (3, "It's  a\n\ntest ", "x", 1), (9, "word " * 9000, "x", 2), (4, "<|endoftext|> here", "x", 2)]


@settings(max_examples=300, deadline=None)
@given(st.lists(st.sampled_from(PARTS), max_size=40))
def test_encoding_equals_the_library(parts):
    text = "".join(parts)
    want = TOKENIZER.encode(text, add_special_tokens=False).ids
    assert ENCODER.encode([text, "x"])[0].tolist() == want
    assert TIGHT.encode(["y", text])[1].tolist() == want
    assert TIGHT.counts([text, text]).tolist() == [len(want)] * 2


@settings(max_examples=200, deadline=None)
@given(st.lists(st.text(max_size=30), max_size=4))
def test_encoding_of_any_text(texts):
    assert [x.tolist() for x in ENCODER.encode(texts)] == [TOKENIZER.encode(t, add_special_tokens=False).ids for t in texts]


def thue_morse(n, a, b):
    return "".join(b if i.bit_count() % 2 else a for i in range(n))


def test_pretokens_that_polynomial_hashes_confuse():
    texts = [thue_morse(n, a, b) for n in (16, 40, 48, 49, 64, 1024, 2048, 4096) for a, b in ("ab", "ba")]
    for encoder in (ENCODER, TIGHT, ENCODER):
        assert [x.tolist() for x in encoder.encode(texts)] == [TOKENIZER.encode(t, add_special_tokens=False).ids for t in texts]
        assert encoder.counts(texts).tolist() == [len(TOKENIZER.encode(t, add_special_tokens=False).ids) for t in texts]


def test_counts_of_many_new_pretokens_at_once():
    text = " ".join(f"q{i}z" for i in range(30_000))
    want = len(TOKENIZER.encode(text, add_special_tokens=False).ids)
    known = lookup([" q1", "z"], np.array([1, 1], np.int32))
    assert PretokenEncoder(PATH).counts([text]).tolist() == [want]
    assert PretokenEncoder(PATH).counts([text, "", text], known).tolist() == [want, 0, want]


def test_a_pretoken_never_stands_in_for_one_of_equal_hash():
    encoder = PretokenEncoder(PATH)
    tokens, _ = encoder.split(["one two three"])
    for held in (["one"], [" two", "one"]):
        other, _ = encoder.split(held)
        table = WordTable(4)
        # the table is told that its texts have the hashes of the first pre-tokens
        table.add(tokens.hashes[: len(held)], *other.words(np.arange(len(held))), (other.last - other.first)[: len(held)])
        found = table.find(tokens)
        assert found[0] == (0 if held[0] == "one" else -2) and found[2] == -1
    known = lookup(["one", " two"], np.array([7, 9], np.int32))
    assert encoder.counts(["one two three"], known).tolist() == [17]


@pytest.mark.parametrize("two_tier", [True, False])
def test_counts(spark, two_tier):
    got = sorted(count_tokens(spark.createDataFrame(ROWS, SCHEMA), limit=4, two_tier=two_tier).collect(), key=str)
    want = [(i, len((t or "").encode()), n := len(TOKENIZER.encode(t or "", add_special_tokens=False).ids), n > 4) for i, t, _, _ in ROWS]
    assert sorted(map(tuple, got), key=str) == sorted(want, key=str)
    assert count_tokens(spark.createDataFrame([], SCHEMA)).count() == 0


def check_packing(rows, texts, capacity):
    sequences, pieces = defaultdict(list), defaultdict(list)
    for r in rows:
        sequences[r.sequence_id].append((r.offset, r.length))
        pieces[r.doc_id].append(r)
    padding = 0
    for parts in sequences.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at and length > 0
            at += length
        assert at <= capacity
        padding += 0 if at & (at - 1) == 0 else capacity - at
    for key, found in pieces.items():
        ids = np.array([*TOKENIZER.encode(texts[key] or "", add_special_tokens=False).ids, 0], "<u4")
        per_row = defaultdict(int)
        for r in found:
            assert r.doc_tokens == len(ids)
            assert r.ids_crc32 == zlib.crc32(ids[r.start : r.start + r.length].tobytes())
            for i in range(r.start, r.start + r.length):
                per_row[i] += 1
        assert len(per_row) == len(ids) and len(set(per_row.values())) == 1
    assert set(pieces) == set(texts)
    return padding


def test_packing(spark):
    rows = pack_documents(spark.createDataFrame(ROWS, SCHEMA), capacity=64, max_segments=3).collect()
    assert check_packing(rows, {i: t for i, t, _, _ in ROWS}, 64) == 0
    assert pack_documents(spark.createDataFrame([], SCHEMA)).count() == 0


def test_packing_limits():
    rng, packer = np.random.default_rng(3), VectorPacker(64, 5, 40)
    items = {i: (int(n), int(rng.integers(0, n + 1))) for i, n in enumerate(rng.integers(1, 64, 400))}
    for i, (n, loss) in items.items():
        packer.add(i, 0, n, min(loss, 40))
    placed = defaultdict(int)
    sequences = list(packer.pack())
    for s in sequences:
        assert sum(p[2] for p in s) <= 64 and len(s) <= 5 and sum(p[3] for p in s) <= 40
        for item, _, n, _ in s:
            placed[item] += n
    assert placed == {i: n for i, (n, _) in items.items()}
    lower = max(sum(n for n, _ in items.values()) / 64, sum(min(x, 40) for _, x in items.values()) / 40)
    assert len(sequences) <= 1.15 * lower + 2


def test_prompt_tokens_bear_no_loss(spark):
    chats = spark.createDataFrame([(1, "a question " * 40, False), (1, "an answer " * 40, True), (2, "more " * 90, True)], "doc_id long, text string, bears boolean")
    rows = pack_documents(chats, loss_col="bears", capacity=128, max_loss=60, carry=("bears",)).collect()
    by = defaultdict(int)
    for r in rows:
        assert r.loss_tokens == (r.length if r.bears else 0)
        by[r.sequence_id] += r.loss_tokens
    assert max(by.values()) <= 60


def test_binary_parts():
    parts = list(binary_parts([("a", 0, 30, 30), ("b", 5, 7, 0)]))
    assert [sum(p[2] for p in s) for s in parts] == [32, 4, 1]


class Counting:
    """A tokenizer that counts the results its batches give."""

    def __init__(self, tokenizer):
        self.tokenizer, self.results = tokenizer, 0

    def encode_batch_fast(self, texts, **how):
        self.results += len(texts)
        return self.tokenizer.encode_batch_fast(texts, **how)

    def __getattr__(self, name):
        return getattr(self.tokenizer, name)


def test_new_words_of_a_chunk_are_one_call_of_the_library():
    """One result for all new words, not one for each, which cost more than the words themselves."""
    enc = PretokenEncoder(vocabulary_path("byte_bpe_50k.json"))
    texts = [f"wort{i} mot{i * i} 它{i}们 don't {'x' * i} naïve {chr(200 + i)}{i}" for i in range(60)]
    want = [enc.tokenizer.encode(t, add_special_tokens=False).ids for t in texts]
    enc.tokenizer = Counting(enc.tokenizer)
    assert [x.tolist() for x in enc.encode(texts)] == want
    assert enc.tokenizer.results <= 2  # one for words that are held, one for those too long


def test_bytes_that_a_vocabulary_lacks(tmp_path):
    made = Tokenizer(models.BPE(vocab={"a": 0, "b": 1, "ab": 2, "Ġ": 3, "Ġab": 4}, merges=[("a", "b"), ("Ġ", "ab")]))
    made.pre_tokenizer = pre_tokenizers.ByteLevel(add_prefix_space=False)
    made.save(path := str(tmp_path / "few.json"))
    texts = ["ab abc cab", "c", "cc cc", "ab ab ba", "", "bé a"]
    assert [x.tolist() for x in PretokenEncoder(path).encode(texts)] == [made.encode(t, add_special_tokens=False).ids for t in texts]
