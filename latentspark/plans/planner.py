"""Physical choices that depend on measured sizes.  Each returns a plain DataFrame or a name."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

UNROLL_TOPICS = 16
ARRAY_TOPICS = 64


def choose_kernel(k: int) -> str:
    """How to draw a topic: unrolled columns in generated code, arrays, or the sparse Arrow kernel."""
    return "columns" if k <= UNROLL_TOPICS else "arrays" if k <= ARRAY_TOPICS else "sparse"


def choose_layout(tokens: int, distinct_pairs: int) -> str:
    """One entry for each token, or one for each distinct word of a document where words repeat often."""
    return "unique" if tokens >= 4 * distinct_pairs else "token"


def model_bytes(vocab_size: int, k: int, cell_bytes: int = 8) -> int:
    return vocab_size * k * cell_bytes


def choose_model_path(vocab_size: int, k: int, broadcast_bytes: int = 256 << 20) -> str:
    """Broadcast a model of known bounded size; beyond it slice by bucket."""
    return "broadcast" if model_bytes(vocab_size, k) <= broadcast_bytes else "slice"


def join_model(tokens: DataFrame, model: DataFrame, vocab_size: int, k: int, broadcast_bytes: int = 256 << 20, heads: int = 1000) -> DataFrame:
    """Tokens with their word's counts: broadcast, or the most frequent words broadcast and the rest shuffled."""
    if choose_model_path(vocab_size, k, broadcast_bytes) == "broadcast":
        return tokens.join(F.broadcast(model), "word_id")
    head, tail = F.col("word_id") < heads, F.col("word_id") >= heads  # ids are frequency ranks
    return tokens.where(head).join(F.broadcast(model.where(head)), "word_id").unionByName(tokens.where(tail).join(model.where(tail), "word_id"))


def buckets_for(tokens: int, per_bucket: int = 10_000_000) -> int:
    return max(1, -(-tokens // per_bucket))
