"""The corpus operators' queries and the SQL that DuckDB compares them with, where SQL can express them. The pipeline over them is corpus_pipeline.py at the top."""

from __future__ import annotations

from .decontaminate import op8_benchmark_decontamination
from .langid import op6_language_id
from .lmscore import op7_lattice_likelihood
from .mixing import op3_mixing
from .neardup import op9_minhash_neardup
from .quality import OP10_SQL, op10_quality_divergence
from .substrings import OP2_SQL, op2_suffix_dedup
from .toxicity import op4_toxicity
from .urlfilter import op5_url_filter
from .warc import OP1_SQL, op1_warc_archives

QUERIES = {
    "op1_warc_archives": op1_warc_archives,
    "op2_suffix_dedup": op2_suffix_dedup,
    "op3_mixing": op3_mixing,
    "op4_toxicity": op4_toxicity,
    "op5_url_filter": op5_url_filter,
    "op6_language_id": op6_language_id,
    "op7_lattice_likelihood": op7_lattice_likelihood,
    "op8_benchmark_decontamination": op8_benchmark_decontamination,
    "op9_minhash_neardup": op9_minhash_neardup,
    "op10_quality_divergence": op10_quality_divergence,
}
ORACLES: dict[str, str] = {"op1_warc_archives": OP1_SQL, "op2_suffix_dedup": OP2_SQL, "op10_quality_divergence": OP10_SQL}
