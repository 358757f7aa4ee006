"""Values of players in coalitions, on Spark."""
