"""The driver-visible queries of this subpackage and their SQL."""

from __future__ import annotations

from .op1_quality import op1_quality
from .op10_simhash_dedup import op10_simhash_dedup
from .op2_wavelet_store import op2_wavelet_store
from .op3_language import op3_language
from .op4_token_counts import op4_token_counts
from . import op5_url_templates as _op5
from .op5_url_templates import op5_url_templates
from . import op6_license_scan as _op6
from .op6_license_scan import op6_license_scan
from .op7_piecewise_hash import op7_piecewise_hash
from .op8_bpe_codec import op8_bpe_codec
from .op9_decontaminate import op9_decontaminate

QUERIES = {f.__name__: f for f in (op1_quality, op2_wavelet_store, op3_language, op4_token_counts, op5_url_templates, op6_license_scan, op7_piecewise_hash, op8_bpe_codec, op9_decontaminate, op10_simhash_dedup)}
ORACLE_SQL: dict[str, str] = {"op5_url_templates": _op5.oracle_sql(), "op6_license_scan": _op6.oracle_sql()}
