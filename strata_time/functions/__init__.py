"""Part of strata_time."""
