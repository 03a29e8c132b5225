"""Reading and writing sequences, edges and relation lists."""
