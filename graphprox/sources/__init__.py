"""Tables, edge lists, generators and the graphs that are built from them."""
