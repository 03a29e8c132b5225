"""UDFs and table functions; built-in expressions stay the default, these are checked against them."""
