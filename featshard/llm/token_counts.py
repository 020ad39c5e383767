"""Operator 8: token counts by the whole-token shortcut."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from featshard.llm.common import map_texts
from featshard.llm.encoders import encoder


def count_tokens(docs: DataFrame, path: str, text: str = "text", limit: int = 512) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit (n_tokens > limit) of every whole text.

    One pass, no shuffle.  Vocabulary strings proven (offline, by the library itself) to encode
    alone as one token are counted straight from the pre-token split; the library merges only
    the other pre-tokens.  Null or empty text: 0 bytes, 0 tokens.  Repeated rows stay repeated;
    null doc_id stays null; other columns are ignored."""

    def run(texts: list[str | None]) -> dict[str, list[int]]:
        e = encoder(path)
        return {"n_bytes": [len(t.encode()) if t else 0 for t in texts], "n_tokens": list(map(e.count, texts))}

    counted = map_texts(docs, text, run, "n_bytes long, n_tokens long")
    return counted.withColumn("over_limit", F.col("n_tokens") > F.lit(limit))
