"""Synopses, partitioners, range query, joins, zonal statistics and operators around them."""
