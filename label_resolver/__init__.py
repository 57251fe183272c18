"""Entity resolution with stand-in labels, native to Spark."""
