"""Planning of searches and cost reports."""
