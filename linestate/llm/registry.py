"""Queries of this subpackage and their SQL twins."""

from __future__ import annotations

from .byte_bpe import op2_byte_bpe
from .embedding_dedup import op8_embedding_dedup
from .line_dedup import SQL as LINE_SQL
from .line_dedup import op6_line_dedup
from .ngram_join import op3_ngram_join
from .packing import op7_packing
from .passages import op6_passage_dedup
from .pii import op10_pii
from .quality import SQL as QUALITY_SQL
from .quality import op1_quality_rules
from .sharding import op4_sharding
from .toxicity import op5_toxicity
from .warc import SQL as WARC_SQL
from .warc import op9_warc

QUERIES = {f.__name__: f for f in (op1_quality_rules, op2_byte_bpe, op3_ngram_join, op4_sharding, op5_toxicity, op6_line_dedup, op6_passage_dedup, op7_packing, op8_embedding_dedup, op9_warc, op10_pii)}
SQL = {"op1_quality_rules": QUALITY_SQL, "op6_line_dedup": LINE_SQL, "op9_warc": WARC_SQL}
