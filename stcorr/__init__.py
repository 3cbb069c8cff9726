"""Space-time correlation discovery over collections of tables, as DataFrame plans."""
