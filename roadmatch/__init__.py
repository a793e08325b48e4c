"""Joint matching of many sparse GPS trips to a road network, on Spark."""
