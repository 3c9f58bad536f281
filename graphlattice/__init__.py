"""graphlattice: frequent connected patterns in graphs whose vertex labels live in a taxonomy, on Spark."""
