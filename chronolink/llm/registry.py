"""The queries of this subpackage, for the registry at the top of the repository.

The two with SQL are in ``oracles``; each of the others is held against a brute-force version, a round trip or held-out
accuracy in tests/llm.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .decontaminate import op7_template_decontamination
from .language import op4_language_ecoc
from .mixing import op8_entropy_mixing
from .mjpeg import op2_avi_mjpeg
from .oracles import ORACLES as ORACLES
from .ngram_join import op6_ngram_jaccard
from .pii import op9_pii_boosting
from .secrets import op5_secret_grammar
from .suffix_dedup import op1_suffix_dedup
from .toxicity import op3_toxicity_fm
from .wrappers import op10_html_wrappers

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (op1_suffix_dedup, op2_avi_mjpeg, op3_toxicity_fm, op4_language_ecoc, op5_secret_grammar, op6_ngram_jaccard, op7_template_decontamination, op8_entropy_mixing, op9_pii_boosting, op10_html_wrappers)
}
