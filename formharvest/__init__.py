"""formharvest: form-driven content harvesting as a Spark analytics engine."""
