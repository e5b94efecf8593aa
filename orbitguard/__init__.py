"""orbitguard: structural anonymity of graphs and corpus operators on Spark."""
