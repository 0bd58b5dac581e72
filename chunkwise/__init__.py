"""Star-schema queries cut into chunk subqueries that are scheduled, re-executed, checkpointed and merged."""
