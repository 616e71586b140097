"""Graph views over tables, generators and adjacency layouts."""
