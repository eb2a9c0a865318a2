"""Range-aggregate cubes on Spark: exact box sums over multidimensional grids."""
