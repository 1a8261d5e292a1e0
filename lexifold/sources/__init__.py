"""Tables, literal fixtures and the dictionary as a Spark data source."""
