"""Column functions: curve keys, codecs, measures, SQL registrations."""
