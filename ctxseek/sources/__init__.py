"""Where corpora and tables come from, and where results go."""
