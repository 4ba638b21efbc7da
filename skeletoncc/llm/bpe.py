"""BPE encoding and decoding with a pair occurrence index.

The distinct words of a batch are laid out as one array of symbols. An index maps
each mergeable pair to all its positions; the lowest active rank is taken from a
heap, applied at its positions, and the lists of the pairs it touches are updated.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import re
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from tokenizers import Regex, Tokenizer
from tokenizers.pre_tokenizers import Split


def byte_letters() -> list[str]:
    """The printable stand-in of each byte: itself where printable, else from U+0100 on."""
    plain = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    spare = iter(range(0x100, 0x200))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


class WordBpe:
    """A word-end BPE read from a tokenizers JSON file (lower case, white space dropped)."""

    def __init__(self, path: str, cache_words: int = 400_000):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.suffix = model["end_of_word_suffix"] or ""
        self.special = {x["content"]: x["id"] for x in spec["added_tokens"]}
        self.names = {i: t for t, i in self.vocab.items()} | {i: t for t, i in self.special.items()}
        self.ranks: dict[tuple[int, int], tuple[int, int]] = {}
        for rank, pair in enumerate(model["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            self.ranks[self.vocab[a], self.vocab[b]] = (rank, self.vocab[a + b])
        letters = byte_letters()
        self.inner = np.array([self.vocab[c] for c in letters], np.int64)
        self.final = np.array([self.vocab[c + self.suffix] for c in letters], np.int64)
        width = self.width = max(self.names) + 1
        keys = np.array([a * width + b for a, b in self.ranks], np.int64)
        order = np.argsort(keys)
        self.pair_keys = keys[order]
        values = np.array(list(self.ranks.values()), np.int64)
        self.pair_ranks, self.pair_results = values[order, 0], values[order, 1]
        self.by_rank = {int(r): (int(k) // width, int(k) % width, int(x)) for k, r, x in zip(self.pair_keys, self.pair_ranks, self.pair_results, strict=True)}
        pattern = next(x for x in spec["pre_tokenizer"]["pretokenizers"] if x["type"] == "Split")["pattern"]["Regex"]
        # rare letters go through the library's own Unicode tables; merging is always ours
        self.normalizer = Tokenizer.from_file(path).normalizer
        self.splitter = Split(Regex(pattern), behavior="removed", invert=True)
        self.plain = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_]+|\d|(?:[^\s\w]|_)+")
        #: letters and digits on which the standard pattern and the file's pattern agree
        self.easy = re.compile(r"[\x20-\x7e\n\t\r\xa1\xa7-\xa9\xab\xac\xae-\xb1\xb4\xb6-\xb8\xbb\xbf-ɏΑ-ΡΣ-ϿА-я‐-‧€]*")
        self.cut = re.compile("(" + "|".join(re.escape(x) for x in sorted(self.special, key=len, reverse=True)) + ")") if self.special else None
        self.cache: dict[str, tuple[int, str, str]] = {}
        self.cache_words = cache_words

    def words(self, text: str) -> list[str]:
        """The pre-tokens of a text without special tokens."""
        if self.easy.fullmatch(text) and (text.isascii() or unicodedata.is_normalized("NFC", text)):
            # lower case letter by letter: no final sigma
            return self.plain.findall(text.replace("Σ", "σ").lower())
        return [w for w, _ in self.splitter.pre_tokenize_str(self.normalizer.normalize_str(text))]

    def pieces(self, text: str) -> list[str]:
        """Pre-tokens, with special tokens kept whole."""
        if self.cut is None or "<|" not in text:
            return self.words(text)
        out: list[str] = []
        for part in self.cut.split(text):
            out += [part] if part in self.special else self.words(part)
        return out

    def learn(self, words: list[str]) -> None:
        """Put the encodings of distinct new words into the cache."""
        if len(self.cache) + len(words) > self.cache_words:
            self.cache.clear()
        for s, i in self.special.items():
            self.cache[s] = (1, str(i), s)
        raw = [w.encode() for w in words]
        if not raw:
            return
        lengths = np.fromiter(map(len, raw), np.int64, len(raw))
        data = np.frombuffer(b"".join(raw), np.uint8)
        end = np.cumsum(lengths)
        symbol = self.inner[data]
        symbol[end - 1] = self.final[data[end - 1]]
        word = np.repeat(np.arange(len(raw)), lengths)
        self._merge(symbol, word)
        kept = symbol >= 0
        ids, owner = symbol[kept].tolist(), word[kept]
        bounds = np.searchsorted(owner, np.arange(len(raw) + 1)).tolist()
        names, cache = self.names, self.cache
        for w, a, b in zip(words, bounds, bounds[1:], strict=False):
            own = ids[a:b]
            cache[w] = (b - a, " ".join(map(str, own)), " ".join([names[i] for i in own]))

    def _merge(self, symbol: np.ndarray, word: np.ndarray) -> None:
        """Merge in place; a merged symbol sits at its first position, the others become -1."""
        n = len(symbol)
        after = np.arange(1, n + 1)
        before = np.arange(-1, n - 1)
        last = np.flatnonzero(word[1:] != word[:-1])
        after[last] = -1
        after[n - 1 :] = -1
        before[last + 1] = -1
        index: dict[int, list[np.ndarray]] = {}
        heap: list[int] = []

        def add(at: np.ndarray) -> None:
            """Enter the pairs that begin at these positions."""
            at = at[after[at] >= 0]
            if not len(at):
                return
            keys = symbol[at] * self.width + symbol[after[at]]
            found = np.searchsorted(self.pair_keys, keys)
            found[found == len(self.pair_keys)] = 0
            known = self.pair_keys[found] == keys
            at, rank = at[known], self.pair_ranks[found[known]]
            order = np.argsort(rank, kind="stable")
            at, rank = at[order], rank[order]
            cuts = np.flatnonzero(np.diff(rank)) + 1
            starts = [0, *cuts.tolist(), len(rank)] if len(rank) else []
            for a, b in zip(starts, starts[1:], strict=False):
                r = int(rank[a])
                if r not in index:
                    index[r] = []
                    heapq.heappush(heap, r)
                index[r].append(at[a:b])

        add(np.arange(n))
        while heap:
            r = heapq.heappop(heap)
            lists = index.pop(r)
            at = lists[0] if len(lists) == 1 else np.concatenate(lists)
            left, right, result = self.by_rank[r]
            to = after[at]
            at = at[(symbol[at] == left) & (to >= 0) & (symbol[to] == right)]
            if not len(at):
                continue
            if len(at) > 1:
                at = np.unique(at)
                owner = word[at]
                again = np.zeros(len(at), bool)
                again[1:] = owner[1:] == owner[:-1]
                if again.any():  # a word's later occurrences wait until its first is done
                    index[r] = [at[again]]
                    heapq.heappush(heap, r)
                    at = at[~again]
            gone = after[at]
            symbol[at] = result
            symbol[gone] = -1
            nxt = after[gone]
            after[at] = nxt
            after[gone] = -1
            ok = nxt >= 0
            before[nxt[ok]] = at[ok]
            prev = before[at]
            add(np.concatenate([prev[prev >= 0], at]))

    def encode(self, texts: list[str | None]) -> list[list[tuple[int, str, str]]]:
        """Per text, the (count, ids, names) of each pre-token in order."""
        pieces = [self.pieces(t) if t else [] for t in texts]
        if len(self.cache) > self.cache_words:
            self.cache.clear()
        fresh = set()
        for p in pieces:
            fresh.update(p)
        fresh.difference_update(self.cache)
        if len(self.cache) + len(fresh) > self.cache_words:
            self.cache.clear()
            fresh = set().union(*pieces)
        fresh.difference_update(self.special)
        self.learn(sorted(fresh))
        cache = self.cache
        return [[cache[w] for w in p] for p in pieces]


def _groups(texts: list[str | None], most: int) -> Iterator[list[str | None]]:
    at, held = 0, 0
    for i, t in enumerate(texts):
        held += len(t or "")
        if held >= most:
            yield texts[at : i + 1]
            at, held = i + 1, 0
    if at < len(texts):
        yield texts[at:]


def encode_documents(docs: DataFrame, tokenizer: str, text: str = "text", keep_ids: bool = True, chunk_chars: int = 8_000_000) -> DataFrame:
    """Encode a text column and decode it again; adds columns to ``docs``.

    n_tokens long, ids_text string (decimal ids joined by a space), decoded string
    (what the tokenizers library gives back for those ids) when ``keep_ids``, else
    ids_sha256 and decoded_sha256 (lowercase hex) in their place. A null text is
    encoded as the empty text: no tokens. Repeated rows give repeated results, and
    texts of any length are encoded whole. Columns of ``docs`` with the names of the
    added ones are replaced.
    """
    added = {"n_tokens": "bigint"} | ({"ids_text": "string", "decoded": "string"} if keep_ids else {"ids_sha256": "string", "decoded_sha256": "string"})
    kept = [c for c in docs.columns if c not in added]
    slim = docs.select(*[F.col(f"`{c}`") for c in kept])
    out_schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in slim.schema.fields), *(f"{k} {v}" for k, v in added.items())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = WordBpe(tokenizer)
        for batch in batches:
            counts, ids, names = [], [], []
            for group in _groups(batch.column(text).to_pylist(), chunk_chars):
                for parts in model.encode(group):
                    counts.append(sum([p[0] for p in parts]))
                    a, b = " ".join([p[1] for p in parts]), " ".join([p[2] for p in parts])
                    ids.append(a if keep_ids else hashlib.sha256(a.encode()).hexdigest())
                    names.append(b if keep_ids else hashlib.sha256(b.encode()).hexdigest())
            columns = [batch.column(c) for c in kept] + [pa.array(counts, pa.int64()), pa.array(ids, pa.string()), pa.array(names, pa.string())]
            yield pa.RecordBatch.from_arrays(columns, [*kept, *added])

    return slim.mapInArrow(run, out_schema)


def op7_bpe(spark, sf_dir):
    """Encode and decode every document with the public word-end vocabulary."""
    from skeletoncc import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    coded = encode_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"), keep_ids=False)
    return coded.select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256")
