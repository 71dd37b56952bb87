"""Update feeds as streams."""

from partflow.streaming.feeds import deduplicated, feed, late_rows, lifetimes, lived, partition_stream, with_parts

__all__ = ["deduplicated", "feed", "late_rows", "lifetimes", "lived", "partition_stream", "with_parts"]
