"""The queries of this subpackage, and the SQL of those that SQL can express."""

from .chat import OP1_SQL, op1_chat_format
from .decontaminate import OP3_SQL, op3_decontaminate
from .language import op4_language_id
from .lattice import OP2_SQL, op2_lattice
from .minhash import OP6_SQL, op6_minhash
from .pieces import op8_sentencepiece, sentencepiece_unigram
from .repeats import op9_repeats
from .token_counts import op5_token_counts
from .token_ids import op10_token_ids
from .warc import OP7_SQL, op7_warc

QUERIES = {
    "op1_chat_format": op1_chat_format,
    "op2_lattice": op2_lattice,
    "op3_decontaminate": op3_decontaminate,
    "op4_language_id": op4_language_id,
    "op5_token_counts": op5_token_counts,
    "op6_minhash": op6_minhash,
    "op7_warc": op7_warc,
    "op8_sentencepiece": op8_sentencepiece,
    "op9_repeats": op9_repeats,
    "op10_token_ids": op10_token_ids,
    "sentencepiece_unigram": sentencepiece_unigram,
}
ORACLES = {"op1_chat_format": OP1_SQL, "op2_lattice": OP2_SQL, "op3_decontaminate": OP3_SQL, "op6_minhash": OP6_SQL, "op7_warc": OP7_SQL}
