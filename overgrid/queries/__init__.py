"""Registered queries and the SQL that another engine answers them with."""
