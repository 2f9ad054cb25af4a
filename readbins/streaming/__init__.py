"""Streaming: incremental bins, event-time windows, per-key chains."""

from readbins.streaming.events import chain_links, deduplicated, session_windows, sliding_windows, tumbling_windows
from readbins.streaming.incremental import BinStore, incremental_bins

__all__ = ["BinStore", "chain_links", "deduplicated", "incremental_bins", "session_windows", "sliding_windows", "tumbling_windows"]
