"""Observed tuples as a stream."""

from tuplerank.streaming.events import (
    deduplicated, score_arrivals, session_baskets, sliding_counts, slot_state, stream_events, tumbling_counts, view_to_purchase,
)
from tuplerank.streaming.topk import StreamingTopK

__all__ = [
    "StreamingTopK", "deduplicated", "score_arrivals", "session_baskets", "sliding_counts", "slot_state", "stream_events",
    "tumbling_counts", "view_to_purchase",
]
