"""Outlining imprecise regions from point samples, on Spark."""
