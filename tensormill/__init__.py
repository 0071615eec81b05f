"""tensormill: sparse tensor factorisation for Spark."""
