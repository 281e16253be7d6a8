"""Queries of this subpackage, and their SQL."""

from __future__ import annotations

from .bpe import op5_bpe
from .chat import OP9_SQL, op9_chat
from .langid import op10_langid
from .licenses import OP1_SQL, op1_licenses
from .media import op2_media
from .merkle import op3_merkle
from .mixing import OP7_SQL, op7_mixing
from .quality import op6_quality
from .setjoin import OP8_SQL, op8_setjoin
from .toxicity import op4_toxicity

QUERIES = {
    "op1_licenses": op1_licenses,
    "op2_media": op2_media,
    "op3_merkle": op3_merkle,
    "op4_toxicity": op4_toxicity,
    "op5_bpe": op5_bpe,
    "op6_quality": op6_quality,
    "op7_mixing": op7_mixing,
    "op8_setjoin": op8_setjoin,
    "op9_chat": op9_chat,
    "op10_langid": op10_langid,
}

ORACLES = {
    "op1_licenses": OP1_SQL,
    "op7_mixing": OP7_SQL,
    "op8_setjoin": OP8_SQL,
    "op9_chat": OP9_SQL,
}
