"""Reading and writing of tables, profiles and indexes."""
