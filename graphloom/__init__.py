"""graphloom: whole-graph neural-network training and analysis as Spark plans."""
