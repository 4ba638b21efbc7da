"""Secret scans: fixed patterns, and random strings found by their token efficiency."""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import tiktoken
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skeletoncc.llm.textscan import text_chunks

# The patterns of the base kinds, in the order in which ties are listed.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
KINDS = ("assign", "access", "hex", "random")
KEYWORDS = (b"password", b"passwd", b"secret", b"token", b"api_key", b"apikey")

RUN = re.compile(r"[A-Za-z0-9+/_=-]+")
DIGEST = re.compile(r"(?:[0-9a-f]+|[0-9A-F]+)")
DIGEST_SIZES = {32, 40, 48, 56, 64, 96, 128}
UUID = re.compile(r"[0-9a-fA-F]{8}-(?:[0-9a-fA-F]{4}-){3}[0-9a-fA-F]{12}")
#: letters only or digits only, with separators; the token ratio decides on all mixtures
IDENTIFIER = re.compile(r"[A-Za-z+/_=-]+|[0-9+/_=-]+")
IN_RUN = np.zeros(256, bool)
IN_RUN[[*b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"]] = True


class TokenEfficiency:
    """Characters per token of a string under a rank vocabulary."""

    def __init__(self, ranks: str, pattern: str):
        with open(ranks, "rb") as f:
            table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.coder = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=table, special_tokens={})

    def ratio(self, s: str) -> float:
        return len(s) / max(1, len(self.coder.encode_ordinary(s)))


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the fixed patterns, by start and then kind as listed."""
    found = [(m.start(), m.end(), "assign") for m in ASSIGN.finditer(text) if len(m[2]) >= 8]
    found += [(m.start(), m.end(), "access") for m in ACCESS.finditer(text) if m.end() - m.start() >= 16]
    found += [(m.start(), m.end(), "hex") for m in HEX.finditer(text) if m.end() - m.start() >= 32]
    return sorted(found, key=lambda x: (x[0], KINDS.index(x[2])))


def random_spans(text: str, measure: TokenEfficiency, base: list[tuple[int, int, str]], min_chars: int, max_ratio: float) -> list[tuple[int, int, str]]:
    """Long runs with few characters per token, but for digests, identifiers and what base spans cover."""
    out = []
    for m in RUN.finditer(text):
        run = m[0]
        if len(run) < min_chars or UUID.fullmatch(run) or IDENTIFIER.fullmatch(run):
            continue
        if DIGEST.fullmatch(run) and len(run) in DIGEST_SIZES:
            continue
        if any(a <= m.start() and m.end() <= b for a, b, _ in base):
            continue
        if measure.ratio(run) <= max_ratio:
            out.append((m.start(), m.end(), "random"))
    return out


def _suspects(data: np.ndarray, offsets: np.ndarray, min_chars: int) -> np.ndarray:
    """Texts with a run of at least min_chars characters of the run alphabet."""
    inside = IN_RUN[data]
    edges = offsets[1:-1]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    edges = edges[edges < len(data)]
    first[edges] = inside[edges]
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    last[edges[edges > 0] - 1] = inside[edges[edges > 0] - 1]
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    long = end - start >= min_chars
    hit = np.zeros(len(offsets) - 1, bool)
    hit[np.searchsorted(offsets, start[long], "right") - 1] = True
    return hit


def scan_secrets(docs: DataFrame, ranks: str, pattern: str, doc_id: str = "doc_id", text: str = "text", min_chars: int = 20, max_ratio: float = 1.9) -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, n_random, base, spans) of every row of ``docs``.

    ``base`` and ``spans`` list kind:start:end, joined by commas, in code points with the
    end exclusive; ``spans`` also has the random strings. A null text counts as empty and
    has no spans. Whole texts are scanned, of any length; repeated rows are scanned
    alike; other columns are not read. ``max_ratio`` is the largest number of characters
    per token that still counts as random, for runs of ``min_chars`` characters or more.
    """
    slim = docs.select(F.col(f"`{doc_id}`").alias("doc_id"), F.col(f"`{text}`").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        measure = TokenEfficiency(ranks, pattern)
        join = lambda spans: ",".join(f"{k}:{a}:{b}" for a, b, k in spans)
        for batch in batches:
            for part, data, offsets in text_chunks(batch, "text"):
                hit = _suspects(data, offsets, min(min_chars, 32))
                raw = data.tobytes()
                counts = np.zeros((4, part.num_rows), np.int64)
                base_out, all_out = [""] * part.num_rows, [""] * part.num_rows
                for i in range(part.num_rows):
                    own = raw[offsets[i] : offsets[i + 1]]
                    if not hit[i] and b"AKIA" not in own:
                        low = own.lower()
                        if not any(w in low for w in KEYWORDS):
                            continue
                    s = own.decode()
                    base = base_spans(s)
                    more = random_spans(s, measure, base, min_chars, max_ratio)
                    for _, _, kind in base + more:
                        counts[KINDS.index(kind), i] += 1
                    base_out[i] = join(base)
                    all_out[i] = join(sorted(base + more, key=lambda x: (x[0], KINDS.index(x[2]))))
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), *map(pa.array, counts), pa.array(base_out, pa.string()), pa.array(all_out, pa.string())], ["doc_id", "n_assign", "n_access", "n_hex", "n_random", "base", "spans"])

    kind = slim.schema["doc_id"].dataType.simpleString()
    return slim.mapInArrow(run, f"doc_id {kind}, n_assign long, n_access long, n_hex long, n_random long, base string, spans string")


def op6_secrets(spark, sf_dir):
    """Secrets in every document: base kinds and random strings."""
    from skeletoncc import _tokenizer_assets

    found = scan_secrets(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    return found.select("doc_id", "n_assign", "n_access", "n_hex", F.sha2(F.col("base").cast("binary"), 256).alias("base_sha256"), "spans")
