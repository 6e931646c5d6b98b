"""The registered queries of the text operators, and the SQL that checks those that SQL can express."""

from __future__ import annotations

from .language import op8_string_kernel_language
from .licenses import op3_license_compression
from .line_runs import OP4_SQL, op4_line_runs
from .minhash import OP5_SQL, op5_tensored_minhash
from .packing import op1_pack_power_of_two
from .telephony import op7_telephony_audio
from .token_files import op9_arrow_token_files
from .toxicity import op10_ordinal_toxicity
from .vector_join import OP2_SQL, op2_metric_range_join
from .word_bpe import op6_distinct_word_bpe

QUERIES = {f.__name__: f for f in (op1_pack_power_of_two, op2_metric_range_join, op3_license_compression, op4_line_runs, op5_tensored_minhash, op6_distinct_word_bpe, op7_telephony_audio, op8_string_kernel_language, op9_arrow_token_files, op10_ordinal_toxicity)}
ORACLES: dict[str, str] = {"op2_metric_range_join": OP2_SQL, "op4_line_runs": OP4_SQL, "op5_tensored_minhash": OP5_SQL}
