"""The queries of this subpackage and their SQL twins."""

from __future__ import annotations

from corpus_pipeline import run as pipeline

from .ann import op4_ann
from .chat import OP2_SQL, op2_chat
from .decontamination import op10_decontamination
from .linededup import op3_linededup
from .packing import op8_packing
from .quality import op5_quality
from .sharding import op9_sharding
from .simhash import op1_simhash
from .urlfilter import op7_urlfilter
from .warc import op6_warc

QUERIES = {
    "pipeline": pipeline,
    "op1_simhash": op1_simhash,
    "op2_chat": op2_chat,
    "op3_linededup": op3_linededup,
    "op4_ann": op4_ann,
    "op5_quality": op5_quality,
    "op6_warc": op6_warc,
    "op7_urlfilter": op7_urlfilter,
    "op8_packing": op8_packing,
    "op9_sharding": op9_sharding,
    "op10_decontamination": op10_decontamination,
}

ORACLE_SQL: dict[str, str] = {"op2_chat": OP2_SQL}
