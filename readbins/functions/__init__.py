"""Column and table functions: letters, reads, k-mers, graphs, generators."""
