"""Mappings of tables to spatial objects, segments, the catalog and the SQL data source."""
