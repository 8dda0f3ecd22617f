"""Stream databases from tables, literals and generators."""
