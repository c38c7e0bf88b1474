"""Query registry, their SQL, experiments and reports."""
