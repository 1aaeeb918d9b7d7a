"""The corpus pipeline: see keydelta.llm.stages, whose stages and runner these are."""

from keydelta.llm.stages import ORACLE_SQL, STAGES, drop_toxic, encode_pieces, keep_one_of_each, mask_secrets, mix_sources, run

__all__ = ["ORACLE_SQL", "STAGES", "drop_toxic", "encode_pieces", "keep_one_of_each", "mask_secrets", "mix_sources", "run"]
