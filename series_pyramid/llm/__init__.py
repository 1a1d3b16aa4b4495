"""Training-data operators; nothing else in the library imports this subpackage."""

from .op1_phrases import op1_phrases
from .op10_jaccard import op10_jaccard
from .op2_language import op2_language
from .op3_suffix import op3_suffix
from .op4_quality import op4_quality
from .op5_lines import ORACLE as OP5_SQL
from .op5_lines import op5_lines
from .op6_packing import op6_packing
from .op7_chat import ORACLE as OP7_SQL
from .op7_chat import op7_chat
from .op8_decontaminate import op8_decontaminate
from .op9_licenses import ORACLE as OP9_SQL
from .op9_licenses import op9_licenses

QUERIES = {"op10_jaccard": op10_jaccard, "op1_phrases": op1_phrases, "op3_suffix": op3_suffix, "op2_language": op2_language, "op4_quality": op4_quality, "op5_lines": op5_lines, "op6_packing": op6_packing, "op7_chat": op7_chat, "op8_decontaminate": op8_decontaminate, "op9_licenses": op9_licenses}
ORACLES = {"op5_lines": OP5_SQL, "op7_chat": OP7_SQL, "op9_licenses": OP9_SQL}
