"""Query sets over the collections and the plain SQL that they are held against."""
