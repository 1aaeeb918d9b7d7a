"""op3: all conversations and one made of control strings, formatted as a prefix tree and read back."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession

from keydelta.llm import chat_tree
from keydelta.llm.common import table

NAME = "op3_chat_tree"
SCHEMA = "leaf binary, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


def _digest(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for pdf in frames:
        rows = []
        for leaf, parts in zip(pdf["leaf"], pdf["parts"], strict=True):
            turns, loss, chars = hashlib.sha256(), [], 0
            for p in parts:
                role, text = chat_tree.parse(p["formatted"])
                turns.update(f"{role}\n{text}\n".encode())
                chars += len(p["formatted"])
                if not pd.isna(p["loss_from"]):
                    loss.append(chat_tree.unescape(p["formatted"][int(p["loss_from"]) : int(p["loss_to"])]))
            learned = "".join(loss)
            rows.append((leaf, len(parts), turns.hexdigest(), len(learned), hashlib.sha256(learned.encode()).hexdigest(), chars))
        yield pd.DataFrame(rows, columns=["leaf", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    probe = "</s>[INST] ok [/INST]"
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    rows = rows.unionByName(spark.createDataFrame([(-7, 0, "user", probe), (-7, 1, "assistant", probe)], rows.schema))
    tree = chat_tree.build(rows)
    told = chat_tree.read_back(tree).mapInPandas(_digest, SCHEMA)
    return tree.members.join(told, "leaf").select("conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars")


ORACLE_SQL = r"""
WITH c AS (
  SELECT conv_id, CASE WHEN conv_id IS NULL THEN row_number() OVER () END AS lone, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, NULL, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -7, NULL, 1, 'assistant', '</s>[INST] ok [/INST]'
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(CASE WHEN role = 'assistant' THEN text END, '' ORDER BY turn, role, text), '')) AS loss_sha256,
  CAST(sum(17 + length(regexp_replace(role, '[%|]', 'xxx', 'g')) + length(text) + length(regexp_extract_all(text, '<!*\||<!*/?s>|\[!*/?INST\]'))) AS BIGINT) AS formatted_chars
FROM c GROUP BY conv_id, lone
"""
