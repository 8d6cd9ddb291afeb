"""Secret scans: fixed patterns, and random strings found by token efficiency.

Ordinary words and identifiers are cheap under a trained vocabulary; random strings
are not. A run of key-like characters, or a part of it between joints, whose
characters per token fall below a limit is reported, once known digests, numbers and
UUIDs are set aside.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walkprox.llm.pretokens import text_slices, vocabulary_path

#: The base patterns and the order of their kinds.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
KINDS = ("assign", "access", "hex", "random")
KEYWORDS = ("password", "passwd", "secret", "token", "api_key", "apikey")

RUN = re.compile(r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{16,}")
UUID = re.compile(r"[0-9a-fA-F]{8}(-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}")
DIGEST = re.compile(r"[0-9a-fA-F]+")
#: Hex lengths of common digests (32: MD5 … 128: SHA-512).
DIGEST_LENGTHS = frozenset((32, 40, 56, 64, 96, 128))
JOINT = re.compile(r"[+/_=-]+")
NUMBER = re.compile(r"[A-Za-z]?[0-9]+")
LEAST_CHARS = 16
#: Letters of one case are random below this part of the limit only: words of rare languages come close to it.
ONE_CASE = 0.865


@lru_cache(maxsize=2)
def _vocabulary(path: str):
    from walkprox import _tokenizer_assets
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("secrets", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def known_form(run: str) -> bool:
    """Whether a run is a digest, a UUID or a plain number."""
    return bool(NUMBER.fullmatch(run) or UUID.fullmatch(run) or (len(run) in DIGEST_LENGTHS and DIGEST.fullmatch(run)))


def random_spans(run: str, vocabulary: str, most: float) -> list[tuple[int, int]]:
    """The parts of a run that are random: parts between joints, alone and together.

    Words, numbers and known forms between joints are set aside at both ends; what they leave is judged as a
    whole if it is no chain of words and numbers, and each of its parts is judged by itself.
    """
    encode = _vocabulary(vocabulary).encode_ordinary

    def dense(part: str) -> bool:
        limit = most * ONE_CASE if part.isalpha() and (part.isupper() or part[1:].islower()) else most
        return len(part) <= limit * len(encode(part))

    def aside(a: int, b: int) -> bool:
        part = run[a:b]
        return known_form(part) or (part.isalpha() and not (b - a >= LEAST_CHARS and dense(part)))

    chains, out, at = [], [], 0
    for m in UUID.finditer(run):
        chains.append(_parts(run, at, m.start()))
        at = m.end()
    chains.append(_parts(run, at, len(run)))
    for chain in filter(None, chains):
        first, last = 0, len(chain)
        while first < last and aside(*chain[first]):
            first += 1
        while first < last and aside(*chain[last - 1]):
            last -= 1
        if first == last:
            continue
        for a, b in dict.fromkeys(((chain[0][0], chain[-1][1]), (chain[first][0], chain[last - 1][1]))):
            if b - a >= LEAST_CHARS and dense(run[a:b]):
                out.append((a, b))
                break
        else:
            out += [(a, b) for a, b in chain[first:last] if b - a >= LEAST_CHARS and not aside(a, b) and dense(run[a:b])]
    return out


def _parts(run: str, start: int, end: int) -> list[tuple[int, int]]:
    """Ends of the parts between joints; joints at the very ends belong to the first and last part."""
    stops = [m.span() for m in JOINT.finditer(run, start, end)]
    edges = [start, *(x for a, b in stops if a > start and b < end for x in (a, b)), end]
    return [(a, b) for a, b in zip(edges[::2], edges[1::2], strict=True) if b > a]


def find_secrets(text: str, vocabulary: str, most_chars_per_token: float = 2.2) -> list[tuple[str, int, int]]:
    """Spans ``(kind, start, end)`` in code points, by start, then kind; random ones never overlap others."""
    runs = [(m.start(), m.end()) for m in RUN.finditer(text)]
    found = []
    lowered = text.lower()
    if any(k in lowered for k in KEYWORDS):
        found += [("assign", m.start(), m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    if "AKIA" in text:
        found += [("access", m.start(), m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    for a, b in runs:
        if b - a >= 24:
            found += [("hex", m.start(), m.end()) for m in HEX.finditer(text, a, b) if m.end() - m.start() >= 24]
    # what base spans leave of a run is judged like a run; runs and spans are passed once, in order
    taken, next_ = sorted((a, b) for _, a, b in found), 0
    reach = 0
    for a, b in runs:
        at = max(a, min(reach, b))
        while next_ < len(taken) and taken[next_][0] < b:
            x, y = taken[next_]
            next_ += 1
            if x - at >= LEAST_CHARS:
                found += [("random", at + i, at + j) for i, j in random_spans(text[at:x], vocabulary, most_chars_per_token)]
            reach = max(reach, y)
            at = max(at, min(y, b))
        if b - at >= LEAST_CHARS:
            found += [("random", at + i, at + j) for i, j in random_spans(text[at:b], vocabulary, most_chars_per_token)]
    return sorted(found, key=lambda s: (s[1], KINDS.index(s[0])))


def redacted(text: str, spans: list[tuple[str, int, int]], mark: str) -> str:
    """The text with each maximal union of spans replaced; of an assignment only the value goes."""
    cuts = []
    for kind, a, b in spans:
        if kind == "assign":
            a = ASSIGN.match(text, a).start(2)
        cuts.append((a, b))
    out, at = [], 0
    for a, b in sorted(cuts):
        if a >= at:
            out += [text[at:a], mark]
        at = max(at, b)
    return "".join(out) + text[at:]


def _joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def scan_secrets(docs: DataFrame, vocabulary: str = "byte_bpe_50k.tiktoken", *, id_col: str = "doc_id", text_col: str = "text", most_chars_per_token: float = 2.2) -> DataFrame:
    """One row per document: key, ``n_assign``, ``n_access``, ``n_hex``, ``n_random``, ``base_sha256``, ``spans``.

    Whole texts are scanned whatever their length, in time about in proportion to it; a worker holds one slice of
    texts (4 MB, or one longer text) and its spans. A null text is empty and has no
    secret; repeated rows and null keys keep a row each; an empty table gives none; other columns are ignored.
    """
    path = vocabulary_path(vocabulary)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for _, texts in text_slices(batch.column(1)):
                for text in texts:
                    spans = find_secrets(text, path, most_chars_per_token)
                    base = [s for s in spans if s[0] != "random"]
                    rows.append((*(sum(s[0] == k for s in spans) for k in KINDS), hashlib.sha256(_joined(base).encode()).hexdigest(), _joined(spans)))
            columns = list(zip(*rows, strict=True)) if rows else [[] for _ in range(6)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.int64()) for c in columns[:4]), *(pa.array(c, pa.string()) for c in columns[4:])], names=["key", *(f"n_{k}" for k in KINDS), "base_sha256", "spans"])

    slim = docs.select(F.col(id_col).alias("key"), F.col(text_col).alias("text"))
    kind = slim.schema["key"].dataType.simpleString()
    return slim.mapInArrow(scan, f"key {kind}, n_assign long, n_access long, n_hex long, n_random long, base_sha256 string, spans string").withColumnRenamed("key", id_col)


def redact_secrets(docs: DataFrame, vocabulary: str = "byte_bpe_50k.tiktoken", *, text_col: str = "text", length_col: str | None = "n_chars", mark: str = "[REDACTED]", most_chars_per_token: float = 2.2) -> DataFrame:
    """The same rows and columns with secrets replaced by ``mark``, and the length column set anew where a text changed. Null texts stay null."""
    path = vocabulary_path(vocabulary)
    names = docs.columns
    at_text = names.index(text_col)
    at_length = names.index(length_col) if length_col in names else None

    def clean(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            columns = list(batch.columns)
            was = columns[at_text]
            texts, lengths, changed = was.to_pylist(), columns[at_length].to_pylist() if at_length is not None else None, False
            for i, text in enumerate(texts):
                if text and (spans := find_secrets(text, path, most_chars_per_token)):
                    texts[i], changed = redacted(text, spans, mark), True
                    if lengths is not None:
                        lengths[i] = len(texts[i])
            if changed:
                columns[at_text] = pa.array(texts, was.type)
                if lengths is not None:
                    columns[at_length] = pa.array(lengths, columns[at_length].type)
            yield pa.RecordBatch.from_arrays(columns, names=list(names))

    return docs.mapInArrow(clean, docs.schema)
