"""Schemas of the derived tables."""

POSTINGS = "list_id string, pos long, key long"
SEGMENTS = "list_id string, block_no int, seg_no int, s long, n int, dx long, dy long, x_lo long, y_lo long, eps long, first_key long, last_key long, wide boolean, residuals array<long>"
PACKED = "list_id string, block_no int, seg_no int, s long, n int, dx long, dy long, x_lo long, y_lo long, eps long, first_key long, last_key long, wide boolean, residuals binary"
RG_BLOCKS = "list_id string, block_no int, s long, n int, eps long, first_key long, last_key long, segments array<struct<s:long,n:int,dx:long,dy:long,x_lo:long,y_lo:long,wide:boolean>>, payload binary, payload_bits long"
BLOCKS = "list_id string, block_no int, page_from int, page_to int, n long, gap_var double, model_bits double"
BASELINE = "list_id string, block_no int, s long, n int, base_key long, max_key long, payload binary, bits long"
PRIOR = "list_id string, s long, n int, eps long, segments array<struct<s:long,n:int,dx:long,dy:long,x_lo:long,y_lo:long>>, payload binary"
