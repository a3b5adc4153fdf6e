"""Queries of this subpackage, by name; ORACLES has DuckDB SQL where SQL can express the whole result."""

from . import bpe, chat, licenses, packing, pii, quality, secrets, sharding, simhash, topk

QUERIES = {
    "op1_quality_rules": quality.op1_quality_rules,
    "op2_pack_documents": packing.op2_pack_documents,
    "op3_topk_search": topk.op3_topk_search,
    "op4_pii_spans": pii.op4_pii_spans,
    "op5_bpe_roundtrip": bpe.op5_bpe_roundtrip,
    "op6_licence_scan": licenses.op6_licence_scan,
    "op7_secret_scan": secrets.op7_secret_scan,
    "op8_perspective_rotation": chat.op8_perspective_rotation,
    "op9_shuffle_shards": sharding.op9_shuffle_shards,
    "op10_simhash_groups": simhash.op10_simhash_groups,
}

ORACLES: dict[str, str] = {"op3_topk_search": topk.ORACLE, "op6_licence_scan": licenses.ORACLE, "op8_perspective_rotation": chat.ORACLE}
