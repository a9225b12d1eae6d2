"""Where graphs come from: the given tables, edge lists, index directories."""
