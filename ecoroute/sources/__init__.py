"""Given tables, the trip stores derived from them, networks, and a Python data source of map links."""
