"""placegraph: bandwidth-conscious partitioning and processing of large graphs on Spark."""
