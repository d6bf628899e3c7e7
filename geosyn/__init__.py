"""Spark engine for small, mergeable and unmergeable data summaries kept beside immutable files."""
