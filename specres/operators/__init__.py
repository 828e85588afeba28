"""Operators over frames and decoded rows."""

from specres.operators.relational import (
    broadcast_if_small, bucket_agg, digest, fill_gaps, join_asof, join_broadcast, join_hash, join_interval, join_merge, join_theta, moving_agg, top_k_per_group,
)
from specres.operators.scan import meta_aggregate, scan_frames

__all__ = [
    "broadcast_if_small", "bucket_agg", "digest", "fill_gaps", "join_asof", "join_broadcast", "join_hash", "join_interval", "join_merge", "join_theta", "meta_aggregate", "moving_agg", "scan_frames", "top_k_per_group",
]
