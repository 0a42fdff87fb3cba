"""The queries of these operators, and DuckDB SQL where SQL can express their results."""

from __future__ import annotations

from copart.llm import embedding_dedup, ngram_join
from copart.llm.decontamination import op9_decontamination
from copart.llm.embedding_dedup import op10_embedding_dedup
from copart.llm.language import op7_language_id
from copart.llm.lm_scoring import op6_lm_scoring
from copart.llm.ngram_join import op5_ngram_jaccard
from copart.llm.packing import op1_best_fit_packing
from copart.llm.quality import op8_quality
from copart.llm.secrets import op4_secret_scan
from copart.llm.sharding import op2_sharding
from copart.llm.url_filter import op3_url_filter

QUERIES = {
    f.__name__: f
    for f in (op1_best_fit_packing, op2_sharding, op3_url_filter, op4_secret_scan, op5_ngram_jaccard, op6_lm_scoring, op7_language_id, op8_quality, op9_decontamination, op10_embedding_dedup)
}
ORACLES: dict[str, str] = {"op10_embedding_dedup": embedding_dedup.ORACLE, "op5_ngram_jaccard": ngram_join.ORACLE}
