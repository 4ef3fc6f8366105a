"""Descriptions of what is asked for, their checks, cost estimates and the SQL front end."""
