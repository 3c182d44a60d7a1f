"""Streams of updates to a field's modes."""

from .updates import dedup_updates, element_windows, refresh, session_updates, to_table, update_stream, joined_feeds, latest_modes

__all__ = ["dedup_updates", "element_windows", "joined_feeds", "latest_modes", "refresh", "session_updates", "to_table", "update_stream"]
