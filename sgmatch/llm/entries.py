"""Queries of the training-data operators and, where SQL can express them, their oracles."""

from __future__ import annotations

from pyspark.sql import functions as F

from sgmatch.llm.chat import OP1_SQL, op1_chat
from sgmatch.llm.decontam import op5_decontam
from sgmatch.llm.fingerprint import op6_fingerprint
from sgmatch.llm.mixing import op3_mix
from sgmatch.llm.neardup import op7_minhash
from sgmatch.llm.quality import op2_quality
from sgmatch.llm.secret_scan import op4_secrets
from sgmatch.llm.sharding import op9_shard
from sgmatch.llm.sql import EDITED_SQL, MIX_TARGETS_SQL, OP7_SQL, SECRET_BASE_SQL
from sgmatch.llm.toxicity import op8_toxicity
from sgmatch.llm.urls import OP10_SQL, op10_urls

QUERIES = {
    "op1_chat": op1_chat,
    "op2_quality": op2_quality,
    "op3_mix": op3_mix,
    "op4_secrets": op4_secrets,
    "op5_decontam": op5_decontam,
    "op6_fingerprint": op6_fingerprint,
    "op7_minhash": op7_minhash,
    "op8_toxicity": op8_toxicity,
    "op9_shard": op9_shard,
    "op10_urls": op10_urls,
}

#: What SQL can express of the results of ops 3, 4 and 6, through the same operators.
QUERIES |= {
    "mix_targets": lambda s, d: op3_mix(s, d).select("doc_id", "size", "source_size", F.round("target", 3).alias("target")),
    "secret_base_spans": lambda s, d: op4_secrets(s, d).select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256"),
    "edited_digests": lambda s, d: op6_fingerprint(s, d).select("doc_id", "n_chars", "edited_sha256"),
}

ORACLES = {
    "op1_chat": OP1_SQL,
    "op7_minhash": OP7_SQL,
    "op10_urls": OP10_SQL,
    "mix_targets": MIX_TARGETS_SQL,
    "secret_base_spans": SECRET_BASE_SQL,
    "edited_digests": EDITED_SQL,
}
