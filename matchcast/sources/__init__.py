"""Reading tables, corpora and dictionaries; keeping and loading synopses."""
