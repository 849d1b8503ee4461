"""Registered queries: mining methods and the relational operators they lean on."""
