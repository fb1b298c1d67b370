"""Incremental maintenance of select-project-join views at a decoupled warehouse, as set-oriented Spark plans."""
