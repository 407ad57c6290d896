"""Quantiles, ranks and distribution summaries on Spark: exact, rank-band, sampled, digest and turnstile sketches."""
