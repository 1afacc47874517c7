"""What SQL users call: views of a rewriting, the table function of patterns, services as table functions."""
