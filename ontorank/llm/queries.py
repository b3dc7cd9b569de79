"""The queries of this subpackage by name, and the SQL of those that SQL can express."""

from __future__ import annotations

from ontorank.llm.decontaminate import OP5_SQL, op5_decontaminate
from ontorank.llm.language import op2_language
from ontorank.llm.licenses import op10_license_scan
from ontorank.llm.mixing import OP7_SQL, op7_mixing
from ontorank.llm.neighbours import op9_neighbours
from ontorank.llm.ngram_join import OP6_SQL, op6_ngram_join
from ontorank.llm.token_counts import op1_token_counts
from ontorank.llm.toxicity import op4_toxicity
from ontorank.llm.urls import OP3_SQL, op3_url_filter
from ontorank.llm.warc import op8_warc_revisits

QUERIES = {f.__name__: f for f in (op1_token_counts, op2_language, op3_url_filter, op4_toxicity, op5_decontaminate, op6_ngram_join, op7_mixing, op8_warc_revisits, op9_neighbours, op10_license_scan)}
ORACLE_SQL: dict[str, str] = {"op3_url_filter": OP3_SQL, "op5_decontaminate": OP5_SQL, "op6_ngram_join": OP6_SQL, "op7_mixing": OP7_SQL}
