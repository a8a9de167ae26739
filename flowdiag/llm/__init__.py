"""Training-data corpus operators.  Nothing outside this folder imports it."""
