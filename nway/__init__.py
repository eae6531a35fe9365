"""Many-input symmetric joins, early output and overflow handling as Spark plans."""
