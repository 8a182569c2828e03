"""timeplane: joins of relations whose rows are valid over time intervals, as Spark plans."""
