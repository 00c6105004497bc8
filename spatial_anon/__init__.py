"""Publishing user locations without revealing visits to sensitive sites, on Spark."""
