"""The queries of this subpackage, and the DuckDB SQL that some of them must equal."""

from __future__ import annotations

from .exact_dedup import OP8_SQL, op8_exact_dedup
from .language_id import op10_language_id
from .mixing import op9_mixing
from .ngram_join import op4_ngram_join
from .pieces import op1_sentencepiece
from .quality import op6_quality_rules
from .secrets import op7_secret_scan
from .token_files import op2_token_files
from .toxicity import op5_toxicity
from .url_rules import OP3_SQL, op3_url_filters

QUERIES = {
    "op1_sentencepiece": op1_sentencepiece,
    "op2_token_files": op2_token_files,
    "op3_url_filters": op3_url_filters,
    "op4_ngram_join": op4_ngram_join,
    "op5_toxicity": op5_toxicity,
    "op6_quality_rules": op6_quality_rules,
    "op7_secret_scan": op7_secret_scan,
    "op8_exact_dedup": op8_exact_dedup,
    "op9_mixing": op9_mixing,
    "op10_language_id": op10_language_id,
}
ORACLES = {"op3_url_filters": OP3_SQL, "op8_exact_dedup": OP8_SQL}
