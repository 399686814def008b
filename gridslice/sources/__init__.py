"""Tables as volumes, the brick data source and the SQL surface."""
