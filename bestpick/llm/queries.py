"""The registered queries of the training-data operators and the DuckDB statements for those that SQL can express."""

from __future__ import annotations

from bestpick.llm.best_fit_packing import op10_best_fit_packing
from bestpick.llm.chat_format import OP2_SQL, op2_chat_format
from bestpick.llm.decontamination import op6_decontamination
from bestpick.llm.ngram_join import op1_ngram_join
from bestpick.llm.quality_classifier import op8_quality_classifier
from bestpick.llm.quality_rules import OP3_SQL, op3_quality_rules
from bestpick.llm.sharding import op4_sharding
from bestpick.llm.suffix_dedup import op9_suffix_dedup
from bestpick.llm.url_filters import op5_url_filters
from bestpick.llm.warc import op7_warc

QUERIES = {
    "op1_ngram_join": op1_ngram_join,
    "op2_chat_format": op2_chat_format,
    "op3_quality_rules": op3_quality_rules,
    "op4_sharding": op4_sharding,
    "op5_url_filters": op5_url_filters,
    "op6_decontamination": op6_decontamination,
    "op7_warc": op7_warc,
    "op8_quality_classifier": op8_quality_classifier,
    "op9_suffix_dedup": op9_suffix_dedup,
    "op10_best_fit_packing": op10_best_fit_packing,
}
ORACLES = {"op2_chat_format": OP2_SQL, "op3_quality_rules": OP3_SQL}
