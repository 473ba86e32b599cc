"""Corpus pipeline over documents: quality, near-duplicates, repeated substrings, source mixing, packing (meshlake.llm.stages)."""

from meshlake.llm.stages import STAGES, run

#: No stage but mixing can be said in SQL (learned scores, MinHash, tokens); tests hold the stages against brute-force versions.
ORACLE_SQL = None

__all__ = ["ORACLE_SQL", "STAGES", "run"]
