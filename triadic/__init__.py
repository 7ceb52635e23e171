"""Triangle counting, clustering coefficients and the operators around them, as Spark DataFrame plans."""
