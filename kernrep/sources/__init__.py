"""Tables, series views on them, and a data source of synthetic walks."""
