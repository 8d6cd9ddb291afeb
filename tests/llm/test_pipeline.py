"""The pipeline's stages against a brute-force version over a whole small table."""

import hashlib
import math
from collections import Counter

import xxhash

import corpus_pipeline
from tests.llm.test_operators import WORD, base_rules, shingles
from tests.llm.test_tokens import check_packing
from walkprox.llm.common import stored
from walkprox.llm.pretokens import vocabulary_path
from walkprox.llm.secrets import find_secrets, redacted

SF = "/root/testdata/sf0.001"


def grams(text, buckets):
    words = WORD.findall(text or "")
    h = [xxhash.xxh64_digest(w, seed=42)[::-1] for w in words]
    number = lambda b: int.from_bytes(b, "little", signed=True)
    pair = lambda a, b: int.from_bytes(xxhash.xxh64_digest(b, seed=xxhash.xxh64_intdigest(a, seed=42))[::-1], "little", signed=True)
    return [number(x) % buckets for x in h] + [pair(a, b) % buckets for a, b in zip(h, h[1:])]


def half(text):
    number = xxhash.xxh64_intdigest("half", seed=xxhash.xxh64_intdigest(text or "", seed=42))
    return number % 2


def brute_quality(rows, trusted, buckets=1 << 14):
    """Each half is scored by ratios of the other one, whose raw text is weighted to the trusted shares of language and source."""
    of = {r.doc_id: grams(r.text, buckets) for r in rows}
    size = {r.doc_id: base_rules(r.text)[0] for r in rows}
    weight = {}
    for h in (0, 1):
        own = [r for r in rows if half(r.text) == h]
        words, trusted_words = sum(size[r.doc_id] for r in own), sum(size[r.doc_id] for r in own if r.doc_id in trusted)
        share = {}
        for column in ("lang", "source"):
            for value in {r[column] or "" for r in own}:
                some = [r for r in own if (r[column] or "") == value]
                raw, good = sum(size[r.doc_id] for r in some), sum(size[r.doc_id] for r in some if r.doc_id in trusted)
                share[column, value] = min(8.0, max(1 / 8, good * words / (raw * trusted_words))) if raw and trusted_words else 1.0
        raw, good = Counter(), Counter()
        for r in own:
            w = math.floor(share["lang", r.lang or ""] * share["source", r.source or ""] * 1024 + 0.5)
            for k in of[r.doc_id]:
                raw[k] += w
            if r.doc_id in trusted:
                good.update(of[r.doc_id])
        scale = good.total() / max(1, raw.total())
        weight[1 - h] = [math.log(good[k] + 5) - math.log(raw[k] * scale + 5) for k in range(buckets)]
    kept = []
    for r in rows:
        b, g = base_rules(r.text), of[r.doc_id]
        if b[0] >= 50 and 100 * b[4] <= 50 * b[0] and sum(weight[half(r.text)][k] for k in g) >= -0.05 * len(g):
            kept.append(r.doc_id)
    return kept


def brute_first_of_groups(rows):
    sets = {r.doc_id: shingles(r.text) for r in rows}
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for n, i in enumerate(ids):
        for j in ids[:n]:
            if sets[i] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]) - 1e-9:
                x, y = find(i), find(j)
                parent[max(x, y)] = min(x, y)
    return [i for i in ids if find(i) == i]


def brute_mix(rows, limit, seed=7):
    tokens = Counter()
    for r in rows:
        tokens[r.source] += len(WORD.findall(r.text))
    most, least = max(tokens.values()), min(tokens.values())
    a = 0.0 if most / least <= limit else math.ceil((1 - math.log(limit) / math.log(most / least)) * (1 << 20)) / (1 << 20)
    out = Counter()
    for s, own in tokens.items():
        left = max(own, math.floor((own / most) ** (a - 1) * own + 1e-6))
        epoch = 0
        while left > 0:
            order = sorted((int(hashlib.md5(f"{seed}:{epoch}:{r.doc_id}".encode()).hexdigest()[:15], 16), r.doc_id, len(WORD.findall(r.text))) for r in rows if r.source == s)
            for _, i, n in order:
                if left > 0:
                    out[i] += 1
                left -= n
            epoch += 1
    return out


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, path = docs.columns, vocabulary_path("byte_bpe_50k.tiktoken")
    trusted = {r.doc_id for r in spark.read.parquet(f"{SF}/labels.parquet").collect() if r.quality == 1}
    before, names = docs.collect(), [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality_rules", "ngram_join", "secret_scan", "mixing", "packing"]
    for name, stage in corpus_pipeline.STAGES:
        docs = stored(stage(spark, docs, SF), "test")
        rows = docs.collect()
        if name != "packing":
            assert docs.columns == columns
        if name == "quality_rules":
            assert sorted(r.doc_id for r in rows) == sorted(brute_quality(before, trusted))
        elif name == "ngram_join":
            assert sorted(r.doc_id for r in rows) == brute_first_of_groups(before)
        elif name == "secret_scan":
            want = {r.doc_id: redacted(r.text, find_secrets(r.text, path), "[REDACTED]") for r in before}
            assert {r.doc_id: r.text for r in rows} == want
            assert all(r.n_chars == len(r.text) for r in rows if r.text != next(x.text for x in before if x.doc_id == r.doc_id))
        elif name == "mixing":
            assert Counter(r.doc_id for r in rows) == brute_mix(before, 2.0)
        else:
            # no padding, gapless sequences, right ids, and all of a document's ids as often as it was emitted
            assert check_packing(rows, {r.doc_id: r.text for r in before}, 1024) == 0
            held = Counter()
            for r in rows:
                held[r.doc_id] += r.length
            copies, size = Counter(r.doc_id for r in before), {r.doc_id: r.doc_tokens for r in rows}
            assert held == Counter({i: copies[i] * size[i] for i in copies})
        before = rows


def test_stages_on_odd_tables(spark, tmp_path):
    """Empty tables, null keys and texts, repeated rows, and extra columns whose names clash with the operators' own."""
    schema = "doc_id long, text string, lang string, source string, n_chars long, kept string, n_words int, key string, cls int, spans string"
    text = " ".join(f"w{i * i % 211}" for i in range(120))
    rows = [(1, text, "en", "a", 5, "x", 1, "k", 2, "s"), (1, text, "en", "a", 5, "x", 1, "k", 2, "s"), (None, text + " more", None, None, None, None, None, None, None, None), (2, None, "en", "a", 0, "", 0, "", 0, ""), (3, "", "en", "b", 0, "", 0, "", 0, "")]
    spark.createDataFrame([(1, 1)], "doc_id long, quality int").write.parquet(f"{tmp_path}/labels.parquet")
    for table in (rows, []):
        docs = spark.createDataFrame(table, schema)
        for name, stage in corpus_pipeline.STAGES[:-1]:
            out = stored(stage(spark, docs, str(tmp_path)), "odd")
            assert out.schema.names == docs.schema.names and [f.dataType for f in out.schema] == [f.dataType for f in docs.schema]
            if not table:
                assert out.count() == 0
            elif name == "ngram_join":
                assert sorted((r.doc_id or -1, r.text or "") for r in out.collect()) == [(1, text), (2, ""), (3, "")]
            elif name in ("secret_scan", "mixing"):
                assert {(r.doc_id, r.text, r.key) for r in out.collect()} == {(r[0], r[1], r[7]) for r in table}
        assert corpus_pipeline.STAGES[-1][1](spark, docs, str(tmp_path)).where("start = 0").count() == len(table)
