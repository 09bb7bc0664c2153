"""Training-data operators: packing, language ID, toxicity, HTML extraction, chat formatting, quality, decontamination, sharding,
near-duplicate detection and personal data. Nothing outside this subpackage imports it.

Conventions shared by all operators
-----------------------------------
* An operator reads only the columns it names and returns only its id column and its own columns, so extra columns of the input with
  clashing names are ignored. A pipeline stage passes the columns of ``documents`` through and no others.
* A null text is an empty text; a null id is kept as null (it hashes as a constant); repeated rows are each reported.
* An empty table gives an empty result with the same schema.
"""
