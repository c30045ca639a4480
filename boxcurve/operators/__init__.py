"""Index, probes, displaced probes, exact search, shortening, reports."""
