"""Tables, graph databases derived from them, files of graphs, and sinks."""
