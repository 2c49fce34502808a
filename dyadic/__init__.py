"""A Spark engine for vectors, cubes and streams kept in the Haar wavelet domain."""
