"""The queries of the training-data operators, and their SQL where SQL can say them."""

from __future__ import annotations

from anonclust.llm.decontam import ORACLE as BENCHMARK_SQL, op1_decontaminate
from anonclust.llm.licenses import op2_licenses
from anonclust.llm.linededup import ORACLE as LINES_SQL, op5_line_dedup
from anonclust.llm.minhash import op10_fingerprints
from anonclust.llm.packing import op7_packing
from anonclust.llm.paragraphs import op9_paragraphs
from anonclust.llm.secrets import ORACLE as SECRETS_SQL, op8_secrets
from anonclust.llm.simhash import op6_simhash
from anonclust.llm.tokencount import op4_token_counts
from anonclust.llm.toxicity import op3_toxicity

QUERIES = {f.__name__: f for f in (op1_decontaminate, op2_licenses, op3_toxicity, op4_token_counts, op5_line_dedup, op6_simhash, op7_packing, op8_secrets, op9_paragraphs, op10_fingerprints)}
ORACLES = {"op1_decontaminate": BENCHMARK_SQL, "op5_line_dedup": LINES_SQL, "op8_secrets": SECRETS_SQL}
