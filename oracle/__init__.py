"""SQL that says what the queries say, for another engine."""
