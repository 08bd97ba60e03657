"""The queries of this subpackage and their SQL."""

from __future__ import annotations

from . import bpe, brown_lm, elias_fano, licences, mixing, quality, shards, simhash, tsmedia, warc

QUERIES = {
    "op1_simhash_pigeonring": simhash.query,
    "op2_tiered_shards": shards.query,
    "op3_hierarchical_mix": mixing.query,
    "op4_elias_fano_ids": elias_fano.query,
    "op5_warc_revisits": warc.query,
    "op6_licence_dice": licences.query,
    "op7_transport_stream": tsmedia.query,
    "op8_mcd_outliers": quality.query,
    "op9_brown_lm": brown_lm.query,
    "op10_overlapping_bpe": bpe.query,
}
#: None for what SQL cannot express; those queries are tested against brute force.
SQL: dict[str, str] = {"op2_tiered_shards": shards.SQL, "op5_warc_revisits": warc.SQL, "op6_licence_dice": licences.sql()}
