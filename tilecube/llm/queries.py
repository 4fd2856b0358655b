"""The subpackage's queries and their SQL, by the names they are registered under."""

from __future__ import annotations

from tilecube.llm.decontamination import OP2_SQL, op2_decontamination
from tilecube.llm.exact_dedup import OP6_SQL, op6_exact_dedup
from tilecube.llm.language_id import op4_language_id
from tilecube.llm.mixing import op5_mixing
from tilecube.llm.near_dedup import op8_near_dedup
from tilecube.llm.secret_scans import op10_secret_scans
from tilecube.llm.token_counts import op9_token_counts
from tilecube.llm.token_output import op3_token_output
from tilecube.llm.toxicity import op7_toxicity
from tilecube.llm.warc import op1_warc

QUERIES = {f.__name__: f for f in (op1_warc, op2_decontamination, op3_token_output, op4_language_id, op5_mixing, op6_exact_dedup, op7_toxicity, op8_near_dedup, op9_token_counts, op10_secret_scans)}
#: DuckDB SQL of the queries that SQL can express.
ORACLES: dict[str, str] = {"op2_decontamination": OP2_SQL, "op6_exact_dedup": OP6_SQL}
