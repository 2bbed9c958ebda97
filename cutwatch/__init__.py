"""cutwatch: conductance of evolving communities on large graphs, expressed as Spark plans."""
