"""Functions for SQL users: pattern UDTFs, an aggregate and temp views."""
