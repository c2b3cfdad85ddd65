"""Guided target search on single-rooted DAGs, as Spark jobs."""
