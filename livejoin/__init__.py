"""A PySpark engine that keeps acyclic join and join-aggregate queries answerable while their tables change."""
