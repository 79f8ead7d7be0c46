"""Tables in and out: given tables, saved indexes, a page-skipping data source."""
