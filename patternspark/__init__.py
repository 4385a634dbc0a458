"""patternspark: graph-pattern queries over labelled directed graphs, written as Spark plans."""
