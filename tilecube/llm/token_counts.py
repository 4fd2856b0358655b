"""Token counts: byte-pair merging with a heap and a linked list, without making identifiers.

For each pre-token the adjacent pair of lowest rank is popped again and again; its symbols are joined
and the new neighbours pushed. The count is the number of first symbols less the merges.

Defined results: null text counts as empty (0 bytes, 0 tokens); rows are counted one by one, so repeated
rows and ids stay; columns of the input other than the id and the text are not read; a table
without rows gives none. A file of another shape than plain byte-level BPE (with a normalizer, a prefix space, byte
fallback or the like) is refused.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecube.llm.common import per_batch, table, text_groups
from tilecube.llm.pretokens import TokenCache, added_pattern, read_spec, tokens_of

LIMIT = 512
_counters: dict[str, PairMerger] = {}


def byte_letters() -> dict[int, str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(rest)}


class PairMerger:
    """Counts of a byte-level BPE, read from a tokenizers .json file."""

    def __init__(self, path: str):
        spec, added = read_spec(path)
        model = spec["model"]
        ids = model["vocab"]
        letters = byte_letters()
        self.of_byte = [ids[letters[b]] for b in range(256)]
        pairs = (m.split(" ") if isinstance(m, str) else m for m in model["merges"])
        self.rank = {(ids[a], ids[b]): (r, ids[a + b]) for r, (a, b) in enumerate(pairs)}
        self.added = added_pattern(added)
        self.cache = TokenCache(lambda tokens: [self.count(t.encode("utf-8", "surrogatepass")) for t in tokens])

    def count(self, word: bytes) -> int:
        n = len(word)
        symbol = [self.of_byte[b] for b in word]
        after = list(range(1, n + 1))
        before = list(range(-1, n - 1))
        rank = self.rank.get
        heap = [(*r, i, i + 1) for i in range(n - 1) if (r := rank((symbol[i], symbol[i + 1])))]
        heapq.heapify(heap)
        left = n
        while heap:
            r, made, i, j = heapq.heappop(heap)
            # A pair is stale when either end was joined since, or when they aren't neighbours any more.
            if symbol[i] < 0 or symbol[j] < 0 or after[i] != j or (rank((symbol[i], symbol[j])) or (-1,))[0] != r:
                continue
            symbol[i], symbol[j] = made, -1
            left -= 1
            k = after[i] = after[j]
            if k < n:
                before[k] = i
                if x := rank((made, symbol[k])):
                    heapq.heappush(heap, (*x, i, k))
            if (k := before[i]) >= 0 and (x := rank((symbol[k], made))):
                heapq.heappush(heap, (*x, k, i))
        return left

    def counts(self, texts: list[str]) -> np.ndarray:
        """Tokens of each text; a special string inside a text is one token, as by the library's default."""
        out = np.zeros(len(texts), np.int64)
        parts, owner = [], []
        for i, t in enumerate(texts):
            pieces = self.added.split(t) if self.added else [t]
            out[i] = len(pieces) - 1
            parts += pieces
            owner += [i] * len(pieces)
        names, place, sizes = tokens_of(parts)
        if names:
            each = np.array(self.cache.get(names), np.int64)[place]
            np.add.at(out, np.repeat(np.array(owner), sizes), each)
        return out


def merger(path: str) -> PairMerger:
    """One merger for a file in each process."""
    if path not in _counters:
        _counters[path] = PairMerger(path)
    return _counters[path]


def count_tokens(docs: DataFrame, tokenizer: str, limit: int = LIMIT, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_bytes, n_tokens, over_limit) for each row; `tokenizer` names a file that every executor has."""

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = [t or "" for t in batch.column(1).to_pylist()]
        m = merger(tokenizer)
        n = np.concatenate([m.counts(texts[a:b]) for a, b in text_groups(texts)])
        return pa.record_batch([batch.column(0), batch.column(2), pa.array(n)], ["doc_id", "n_bytes", "n_tokens"])

    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), F.coalesce(F.octet_length(text_col), F.lit(0)).cast("long").alias("n_bytes"))
    got = per_batch(rows, fn, f"doc_id {kind}, n_bytes long, n_tokens long")
    return got.withColumn("over_limit", F.col("n_tokens") > limit)


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tilecube import _tokenizer_assets

    return count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))
