"""Space-time window index over trips on a road network, on PySpark."""
