"""The registered queries, by theme, each with the SQL that must give the same rows."""
