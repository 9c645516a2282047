"""Rules that choose how to run a query before Catalyst sees it."""
