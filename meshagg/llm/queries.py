"""The ten operators as queries, each over its whole table with production parameters, and their SQL where SQL can tell."""

from __future__ import annotations

from meshagg.llm import exact_dedup, mixing, secrets, warc
from meshagg.llm.decontaminate import op2_contaminated
from meshagg.llm.exact_dedup import op8_exact_duplicates
from meshagg.llm.langid import op5_languages
from meshagg.llm.mixing import op4_mixed_sources
from meshagg.llm.near_dedup import op1_near_duplicates
from meshagg.llm.secrets import op3_secret_spans
from meshagg.llm.substring_dedup import op9_repeated_passages
from meshagg.llm.token_output import op6_token_sequences
from meshagg.llm.toxicity import op7_toxicity
from meshagg.llm.warc import op10_web_archive

QUERIES = {f.__name__: f for f in (op1_near_duplicates, op2_contaminated, op3_secret_spans, op4_mixed_sources, op5_languages, op6_token_sequences, op7_toxicity, op8_exact_duplicates, op9_repeated_passages, op10_web_archive)}
SQL = {"op3_secret_spans": secrets.SQL, "op4_mixed_sources": mixing.SQL, "op8_exact_duplicates": exact_dedup.SQL, "op10_web_archive": warc.SQL}
