"""Queries and SQL of this subpackage, as __spark_entry__.py adds them."""

from __future__ import annotations

import corpus_pipeline
from seriesmend.llm.op01_fingerprints import op1_fingerprints
from seriesmend.llm.op02_bpe import op2_byte_bpe
from seriesmend.llm.op03_language import op3_language_id
from seriesmend.llm import op04_ngram_join
from seriesmend.llm import op05_line_dedup, op06_decontaminate, op07_chat, op08_warc
from seriesmend.llm.op09_token_files import op9_token_files
from seriesmend.llm.op10_repeats import op10_repeats

QUERIES = {f.__name__: f for f in (op1_fingerprints, op2_byte_bpe, op3_language_id, op04_ngram_join.op4_ngram_join, op05_line_dedup.op5_line_dedup, op06_decontaminate.op6_decontaminate, op07_chat.op7_chat_format, op08_warc.op8_warc, op9_token_files, op10_repeats)}
QUERIES["pipeline"] = corpus_pipeline.run
SQL = {"op4_ngram_join": op04_ngram_join.SQL, "op5_line_dedup": op05_line_dedup.SQL, "op6_decontaminate": op06_decontaminate.SQL, "op7_chat_format": op07_chat.SQL, "op8_warc": op08_warc.SQL}
