"""Set-containment joins for Spark: signatures, joins, tuning, measures and the operators around them."""
