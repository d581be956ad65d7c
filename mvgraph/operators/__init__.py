"""Methods on graphs, most of them settings of the iterated step."""
