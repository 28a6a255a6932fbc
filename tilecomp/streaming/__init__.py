"""Arrays kept up to date from streams: reductions merge, so every batch is a partial result."""

from tilecomp.streaming.events import deduplicated, enriched, event_stream, run_to_table, tile_updates, user_window_counts, with_sessions

__all__ = ["deduplicated", "enriched", "event_stream", "run_to_table", "tile_updates", "user_window_counts", "with_sessions"]
