"""cellshift: constrained change mining in multidimensional space, built on the Spark DataFrame API."""
