"""Secret scans: fixed patterns, and novelty measured by zstandard primed with dictionaries.

Base findings, leftmost and non-overlapping per kind: `assign` (name, separator, value of 6 or more characters), `access`
(access key ids of 20 or more), `hex` (24 or more hex digits). Beyond them a run of 16 or more key characters that mixes
letters and digits and stands within CONTEXT code points behind a sensitive word is a candidate, and so is each such segment of a
dotted token that stands there; a candidate's marginal cost is what it adds to the
compressed size of the code on both sides, with a dictionary of identifiers and common prose as
prefix. Text that the dictionary or the surroundings predict costs little; keys and tokens cost nearly their entropy. A candidate
that costs NOVEL_BITS a character or more is reported as kind `novel`.

Defined results: null or empty text has no findings (empty strings and digests of them); equal rows give equal
results; other columns are ignored. Work is per row, so copies and hot sources make no groups.
"""

from __future__ import annotations

import bisect
import hashlib
import re

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession

from .common import map_arrow, table

ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ASSIGN_HINT = re.compile(r"(?:password|passwd|secret|token|api_?key)[\"']?\x20*[:=]", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
#: Only runs of 24 pass, and a run is maximal either way, so shorter ones needn't be matched.
HEX = re.compile(r"[0-9a-f]{24,}")
LEAST = {"assign": 6, "access": 20, "hex": 24}
KINDS = ("assign", "access", "hex", "novel")

#: Key characters joined by dots, and the segments within, of any length.
DOTTED = re.compile(r"(?<![A-Za-z0-9+/_=.-])[A-Za-z0-9+/_=.-]{16,}")
CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{16,}")
#: Fixed words of a sensitive context.
SENSITIVE = re.compile(r"key|secret|token|passw|credential|private|auth|bearer|login|access", re.I | re.A)
CONTEXT = 48
#: Code points on each side of a candidate that it is measured against.
AROUND = 4 * CONTEXT
NOVEL_BITS = 5.0
#: Identifiers and prose that shouldn't count as novel.
DICTIONARY = b" ".join(
    w.encode()
    for w in """the and for with that this from your have not are was abcdefghijklmnopqrstuvwxyz ABCDEFGHIJKLMNOPQRSTUVWXYZ 0123456789 00000000 xxxxxxxx
    authorization authentication access_key_id secret_access_key private_key public_key api_key api_token bearer_token client_id client_secret
    session_token refresh_token password_hash username credentials configuration environment connection_string database_url https:// http://
    www. .com .org .net example localhost 127.0.0.1 import return function class static public private protected const string integer boolean
    getElementById addEventListener toString valueOf hashCode initialize application/json Content-Type text/html charset=utf-8 user_agent
    file_name directory index length count size value name type result response request error exception message""".split()
)


def base_spans(text: str) -> list[tuple[int, int, str]]:
    found = []
    if ASSIGN_HINT.search(text):
        found += [(m.start(), m.end(), "assign") for m in ASSIGN.finditer(text) if len(m[2]) >= LEAST["assign"]]
    if "AKIA" in text:
        found += [(m.start(), m.end(), "access") for m in ACCESS.finditer(text) if m.end() - m.start() >= LEAST["access"]]
    found += [(m.start(), m.end(), "hex") for m in HEX.finditer(text)]
    return found


def novelty(before: bytes, candidate: bytes, after: bytes, compressor: zstandard.ZstdCompressor) -> float:
    """Bits a character that the candidate adds to the text around it."""
    return 8 * (len(compressor.compress(before + candidate + after)) - len(compressor.compress(before + after))) / max(1, len(candidate))


def united(spans: list[tuple[int, int, str]]) -> tuple[list[int], list[int]]:
    """Starts and ends of the disjoint runs that the spans cover."""
    starts, ends = [], []
    for a, b, _ in sorted(spans):
        if ends and a <= ends[-1]:
            ends[-1] = max(ends[-1], b)
        else:
            starts.append(a)
            ends.append(b)
    return starts, ends


def novel_spans(text: str, base: list[tuple[int, int, str]], compressor: zstandard.ZstdCompressor) -> list[tuple[int, int, str]]:
    if not SENSITIVE.search(text):
        return []
    found, (starts, ends) = [], united(base)
    for whole in DOTTED.finditer(text):
        for m in CANDIDATE.finditer(text, whole.start(), whole.end()):
            run, (start, end) = m[0], m.span()
            last = bisect.bisect_left(starts, end) - 1
            if run.isalpha() or not any(c.isdigit() for c in run) or run.isdigit() or (last >= 0 and ends[last] > start):
                continue
            near = any(SENSITIVE.search(text, max(0, at - CONTEXT), at) for at in {whole.start(), start})
            # Its own copies nearby don't make a key less of one.
            before, after = (side.replace(run, "") for side in (text[max(0, start - AROUND) : start], text[end : end + AROUND]))
            if near and novelty(before.encode("utf-8", "replace"), run.encode(), after.encode("utf-8", "replace"), compressor) >= NOVEL_BITS:
                found.append((start, end, "novel"))
    return found


def make_compressor() -> zstandard.ZstdCompressor:
    return zstandard.ZstdCompressor(level=9, dict_data=zstandard.ZstdCompressionDict(DICTIONARY, dict_type=zstandard.DICT_TYPE_RAWCONTENT), write_content_size=False, write_checksum=False, write_dict_id=False)


def joined(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in sorted(spans, key=lambda x: (x[0], KINDS.index(x[2]))))


def redacted(text: str, spans: list[tuple[int, int, str]]) -> str:
    """The text with each united span replaced by a mark of its first kind."""
    out, at = [], 0
    for a, b, kind in sorted(spans, key=lambda x: (x[0], KINDS.index(x[2]))):
        if a >= at:
            out += [text[at:a], f"[{kind}]"]
        at = max(at, b)
    return "".join([*out, text[at:]])


def scan_secrets(docs: DataFrame) -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, base_sha256, spans) of each document."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def make():
        compressor = make_compressor()

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            rows = []
            for text in batch.column(1).to_pylist():
                base = base_spans(text or "")
                every = base + novel_spans(text or "", base, compressor)
                rows.append((*(sum(k == name for _, _, k in base) for name in KINDS[:3]), hashlib.sha256(joined(base).encode()).hexdigest(), joined(every)))
            columns = list(zip(*rows, strict=True))
            return pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.int64()) for c in columns[:3]), *(pa.array(c, pa.string()) for c in columns[3:])], names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"])

        return step

    return map_arrow(docs.select("doc_id", "text"), make, f"doc_id {kind}, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def redact_secrets(docs: DataFrame) -> DataFrame:
    """docs with secrets replaced by marks and n_chars counted anew where a text changed; every other column and row stays."""
    names = docs.columns
    at = names.index("text")
    size = names.index("n_chars") if "n_chars" in names else None

    def make():
        compressor = make_compressor()

        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            texts, columns = batch.column(at).to_pylist(), list(batch.columns)
            lengths = columns[size].to_pylist() if size is not None else []
            for i, text in enumerate(texts):
                if text and (base := base_spans(text)) + (more := novel_spans(text, base, compressor)):
                    texts[i] = redacted(text, base + more)
                    if size is not None:
                        lengths[i] = len(texts[i])
            columns[at] = pa.array(texts, pa.string())
            if size is not None:
                columns[size] = pa.array(lengths, columns[size].type)
            return pa.RecordBatch.from_arrays(columns, names=names)

        return step

    return map_arrow(docs, make, docs.schema)


def op9_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_secrets(table(spark, sf_dir, "documents"))
