"""Registered queries: experiments, methods and operators with the SQL that they must equal."""
